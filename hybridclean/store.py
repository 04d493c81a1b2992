"""Storage: value codes, a hash ring, block directories, signatures and links of attributes, and stores of rules and truth."""

from __future__ import annotations

import bisect
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .models import minhash
from .rules.ast import HybridRule


def ring_points(nodes: list[str], points: int = 64) -> list[tuple[int, str]]:
    """(place, node) in order; a node takes many places so that loads even out."""
    return sorted((zlib.crc32(f"{n}#{i}".encode()), n) for n in nodes for i in range(points))


def ring_assign(df: DataFrame, key: str, nodes: list[str], points: int = 64) -> DataFrame:
    """The frame with `node`: the owner of the first place at or after the key's checksum. The ring is small and goes with the task."""
    ring = ring_points(nodes, points)
    places, owners = [p for p, _ in ring], [n for _, n in ring]

    def run(batches):
        for b in batches:
            at = b.column(b.schema.get_field_index("__h")).to_pylist()
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array([owners[bisect.bisect_left(places, h) % len(places)] for h in at], pa.string())], names=[*b.schema.names[:-1], "node"])

    told = df.withColumn("__h", F.crc32(F.col(key).cast("string")))
    return told.mapInArrow(run, ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields), "node string"]))


def remap_fraction(df: DataFrame, key: str, before: list[str], after: list[str]) -> DataFrame:
    """(moved): the share of keys that another node owns afterwards."""
    k = df.select(key).distinct()
    a, b = ring_assign(k, key, before).withColumnRenamed("node", "a"), ring_assign(k, key, after).withColumnRenamed("node", "b")
    return a.join(b, key).agg(F.round(F.avg(F.when(F.col("a") != F.col("b"), 1.0).otherwise(0.0)), 3).alias("moved"))


def block_directory(df: DataFrame, key: str, blocks: int) -> DataFrame:
    """(block, low, high, rows) of range blocks of a key: a reader opens only blocks whose range meets its filter."""
    parted = df.select(key).repartitionByRange(blocks, key)
    return parted.groupBy(F.spark_partition_id().alias("block")).agg(F.min(key).alias("low"), F.max(key).alias("high"), F.count("*").alias("rows"))


def blocks_meeting(directory: DataFrame, low, high) -> DataFrame:
    """The blocks that may hold keys from low to high."""
    return directory.where((F.col("high") >= F.lit(low)) & (F.col("low") <= F.lit(high)))


def encode_values(df: DataFrame, attr: str) -> DataFrame:
    """(value, code): a 63-bit code of each distinct value by its hash, so no order of all values is needed; equal codes of two values raise at join time."""
    return df.select(F.col(attr).alias("value")).where("value is not null").distinct().withColumn("code", F.shiftrightunsigned(F.xxhash64("value"), 1))


def signature(df: DataFrame, attr: str, k: int = 16) -> DataFrame:
    """(attr, place, least): the signature of an attribute's set of values, one row for each permutation; minima combine map-side."""
    one = df.select(minhash(F.array(F.col(attr).cast("string")), k).alias("s")).where("s is not null")
    return one.select(F.posexplode("s").alias("place", "v")).groupBy("place").agg(F.min("v").alias("least")).select(F.lit(attr).alias("attr"), "place", "least")


def link_attributes(signatures: DataFrame, others: DataFrame, least: float = 0.5) -> DataFrame:
    """(attr, other, similarity) of attributes whose value sets resemble each other, by the share of equal signature places."""
    n = signatures.groupBy("attr").agg(F.count("*").alias("k"))
    met = signatures.join(others.select(F.col("attr").alias("other"), "place", "least"), ["place", "least"]).groupBy("attr", "other").agg(F.count("*").alias("same"))
    return met.join(n, "attr").select("attr", "other", F.round(F.col("same") / F.col("k"), 6).alias("similarity")).where(F.col("similarity") >= least)


def locality_codes(df: DataFrame, features: list[str], k: int, sample: int = 1000) -> DataFrame:
    """The frame with `locality`: a spectral code, so that related rows may be stored together.

    The eigenvectors come from the affinity of at most about `sample` rows (chosen by hash), every row takes the code of the nearest of these.
    """
    import numpy as np

    spark = df.sparkSession
    total = max(1, df.count())
    below = min((1 << 63) - 1, -(1 << 63) + (sample << 64) // total)
    got = df.where(F.xxhash64(*features) <= below).select(*(F.col(c).cast("double") for c in features)).limit(2 * sample).toPandas().to_numpy(float)
    if not len(got):
        return df.withColumn("locality", F.lit(0))
    scale = got.std(0) + 1e-9
    x = np.unique(np.round(got / scale, 6), axis=0)
    affinity = np.exp(-((x[:, None] - x[None]) ** 2).sum(-1))
    root = 1 / np.sqrt(affinity.sum(1))
    _, vectors = np.linalg.eigh(root[:, None] * affinity * root[None])
    codes = np.zeros(len(x), np.int64)
    for j in range(min(k, len(x) - 1)):
        codes |= (vectors[:, -2 - j] > 0).astype(np.int64) << j
    shared = spark.sparkContext.broadcast((x, scale, codes))

    def run(batches):
        x, scale, codes = shared.value
        for b in batches:
            rows = np.stack([np.nan_to_num(np.asarray(b.column(b.schema.get_field_index(c)).cast(pa.float64()).to_numpy(zero_copy_only=False), float)) for c in features], 1) / scale
            near = [codes[((x - r) ** 2).sum(1).argmin()] for r in rows]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(near, pa.int64())], names=[*b.schema.names, "locality"])

    return df.mapInArrow(run, ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields), "locality bigint"]))


class RuleStore:
    """Rules with their measures as a Parquet table; the search can go on from a level that was stored."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def save(self, mined: list, level: int = 0) -> None:
        rows = [(m.rule.name, m.rule.to_json(), float(m.support), float(m.confidence), level) for m in mined]
        self.spark.createDataFrame(rows, "name string, rule string, support double, confidence double, level int").write.mode("overwrite").parquet(f"{self.path}/level={level}")

    def load(self) -> list[tuple[HybridRule, float, float]]:
        """Distinct rules, the most confident first."""
        rows = self.spark.read.parquet(self.path).dropDuplicates(["rule"]).orderBy(F.desc("confidence"), F.desc("support"), "name").collect()
        return [(HybridRule.from_json(r.rule), r.support, r.confidence) for r in rows]

    def last_level(self) -> int:
        return self.spark.read.parquet(self.path).agg(F.max("level")).first()[0]
