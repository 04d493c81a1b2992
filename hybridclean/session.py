"""What every query needs from the session it is given: tables, code on the executors, lineage cuts."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

#: Checkpoints after which shuffles and plans that are done with are released.
CUTS_TO_RELEASE = 8
#: Runtime settings for the driver's record of a job: plans without the list of all expressions, and cut at so many characters.
SHORT_PLANS = {"spark.sql.ui.explainMode": "simple", "spark.sql.maxPlanStringLength": "4096"}
ROOT = Path(__file__).resolve().parent


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; the path goes to Spark's reader unchanged, so any file system Spark knows will do."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ship_package(spark: SparkSession) -> None:
    """Make this package importable on executors that do not have it on their path already."""
    here = os.path.realpath(str(ROOT.parent))
    if any(p and os.path.realpath(p) == here for p in os.environ.get("PYTHONPATH", "").split(os.pathsep)):
        return
    context = spark.sparkContext
    if getattr(context, "_hybridclean_shipped", False):
        return
    target = os.path.join(tempfile.mkdtemp(prefix="hybridclean_code_"), "hybridclean_code.zip")
    with zipfile.ZipFile(target, "w") as z:
        for f in sorted(ROOT.rglob("*.py")):
            z.write(f, str(f.relative_to(ROOT.parent)))
    context.addPyFile(target)
    context._hybridclean_shipped = True


def shared_folder(spark: SparkSession) -> str:
    """The folder of checkpoints: the one named by spark.checkpoint.dir, a temporary one only where that is unset."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not context.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="hybridclean_checkpoint_"))
    return context.getCheckpointDir()


@contextmanager
def short_plans(spark: SparkSession) -> Iterator[None]:
    """Jobs run inside leave short plan texts on the driver, which keeps those of a thousand jobs and writes one anew after every stage."""
    before = {k: spark.conf.get(k, None) for k in SHORT_PLANS}
    try:
        for k, v in SHORT_PLANS.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def cut_lineage(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the shared folder; every few of them the driver drops what earlier ones left on its heap."""
    shared_folder(df.sparkSession)
    context = df.sparkSession.sparkContext
    context._hybridclean_cuts = getattr(context, "_hybridclean_cuts", 0) + 1
    with short_plans(df.sparkSession):
        out = df.checkpoint(eager=True)
    if context._hybridclean_cuts % CUTS_TO_RELEASE == 0:
        release(df.sparkSession)
    return out


def release(spark: SparkSession) -> None:
    """Have the driver collect the handles of shuffles that are done with, upon which executors delete their files.

    A driver whose heap fills slowly would keep them all until the end. In one process with its executors it has nothing to tell them.
    """
    if not spark.sparkContext.master.startswith("local["):
        spark.sparkContext._jvm.System.gc()
        trim_driver(spark)


def trim_driver(spark: SparkSession) -> None:
    """Give back to the system what the C allocator of the driver's JVM holds free: many small jobs leave it in pieces.

    Java virtual machines that do not offer this diagnostic command are left as they are.
    """
    context = spark.sparkContext
    jvm, array = context._jvm, context._gateway.new_array
    if not hasattr(context, "_hybridclean_trim"):
        # the server's own class is closed to callers, so its methods are taken from the public interface
        server = jvm.java.lang.management.ManagementFactory.getPlatformMBeanServer()
        commands = jvm.javax.management.ObjectName("com.sun.management:type=DiagnosticCommand")
        methods = {m.getName(): m for m in jvm.java.lang.Class.forName("javax.management.MBeanServer").getMethods()}

        def call(name, *values):
            given = array(jvm.java.lang.Object, len(values))
            for i, v in enumerate(values):
                given[i] = v
            return methods[name].invoke(server, given)

        known = {o.getName() for o in call("getMBeanInfo", commands).getOperations()} if call("isRegistered", commands) else set()
        nothing, no_types = array(jvm.java.lang.Object, 0), array(jvm.java.lang.String, 0)
        context._hybridclean_trim = (lambda: call("invoke", commands, "systemTrimNativeHeap", nothing, no_types)) if "systemTrimNativeHeap" in known else lambda: None
    context._hybridclean_trim()


def stored(df: DataFrame, *repeating: str) -> DataFrame:
    """Cuts lineage by a compressed Parquet table in the shared folder: less disk than a checkpoint, and columns can be pruned.

    Parquet columns named as `repeating`, of few values, are written with a dictionary.
    """
    path = f"{shared_folder(df.sparkSession)}/table-{uuid.uuid4().hex}"
    with short_plans(df.sparkSession):
        coded = {f"parquet.enable.dictionary#{c}": "true" for c in repeating}
        df.write.options(**coded).option("compression", "zstd").option("parquet.enable.dictionary", "false").parquet(path)
    release(df.sparkSession)
    kept = df.sparkSession.read.schema(df.schema).parquet(path)
    kept.stored_at = path
    return kept


def discard(*tables: DataFrame) -> None:
    """Deletes what `stored` wrote; for tables whose readers have all been stored themselves."""
    for t in tables:
        jvm = t.sparkSession.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(t.stored_at)
        path.getFileSystem(t.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def dealt(df: DataFrame, *keys, at_least: int = 1) -> DataFrame:
    """Spread rows over the session's shuffle partitions, by keys or round-robin-free by a hash of them."""
    n = max(at_least, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return df.repartition(n, *keys)
