"""Structured Streaming: windows, joins and violations over a replayed event stream.

The stream is the events table read by the file source, one run over all that is available. Results are collected by
foreachBatch into Parquet next to the checkpoints (or, for windows in complete mode, overwritten there), then read back.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..catalog import query
from ..fixtures import fixture, with_fixtures
from ..operators.relational import scratch
from ..rules.ast import HybridRule, parse_rule
from ..rules.engine import Database, detect_incremental, to_sql
from ..session import stored, table


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = table(spark, sf_dir, "events").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "true").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run the stream over what is there and give its result as a batch frame."""
    spark, path = stream.sparkSession, scratch(stream.sparkSession)

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(f"{path}/out")

    run = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).foreachBatch(put).start()
    run.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/out")


@query("op_stream_tumbling", "select date_trunc('hour', ts) as slot, event_type, count(*) as n from events group by 1, 2")
def _(spark, d):
    w = events_stream(spark, d).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return drained(w, "complete").select(F.col("w.start").cast("timestamp_ntz").alias("slot"), "event_type", "n")


@query("op_stream_sliding", "select s as slot, count(*) as n from (select unnest([date_trunc('hour', ts) - interval 1 hour, date_trunc('hour', ts)]) as s from events) x group by s")
def _(spark, d):
    w = events_stream(spark, d).withWatermark("ts", "1 day").groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return drained(w, "complete").select(F.col("w.start").cast("timestamp_ntz").alias("slot"), "n")


SESSIONS = """select user_id, min(ts) as began, count(*) as n from (
 select user_id, ts, sum(fresh) over (partition by user_id order by ts, event_id) as s from (
 select user_id, ts, event_id, case when lag(ts) over (partition by user_id order by ts, event_id) + interval 30 minute >= ts then 0 else 1 end as fresh from events) x) y group by user_id, s"""


@query("op_stream_session", SESSIONS)
def _(spark, d):
    """All sessions, those still open when the stream ends included."""
    w = events_stream(spark, d).withWatermark("ts", "1 day").groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return drained(w, "complete").select("user_id", F.col("w.start").cast("timestamp_ntz").alias("began"), "n")


@query("op_stream_dedup", "select count(*) as n from (select distinct user_id, event_type from events)")
def _(spark, d):
    return drained(events_stream(spark, d).withWatermark("ts", "36500 days").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type")).agg(F.count("*").alias("n"))


@query("op_stream_static", "select event_id, c_mktsegment from events join customer on user_id = c_custkey")
def _(spark, d):
    c = table(spark, d, "customer").select("c_custkey", "c_mktsegment")
    return drained(events_stream(spark, d).join(c, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment"))


@query("op_stream_stream", "select v.event_id as a, p.event_id as b from events v join events p on v.user_id = p.user_id and v.event_type = 'view' and p.event_type = 'purchase' and p.ts >= v.ts and p.ts <= v.ts + interval 1 hour")
def _(spark, d):
    e = events_stream(spark, d).withWatermark("ts", "2 hours")
    v = e.where("event_type = 'view'").select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("ts").alias("tv"))
    p = events_stream(spark, d).withWatermark("ts", "2 hours").where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("w"), F.col("ts").alias("tp"))
    return drained(v.join(p, F.expr("u = w and tp >= tv and tp <= tv + interval 1 hour")).select("a", "b"))


@query("op_stream_foreach", "select user_id, event_type, count(*) as n from events where value < 10 group by user_id, event_type")
def _(spark, d):
    """Violations of value >= 10 gathered batch by batch."""
    found = drained(events_stream(spark, d).where("value < 10").select("event_id", "user_id", "event_type"))
    return found.dropDuplicates(["event_id"]).groupBy("user_id", "event_type").agg(F.count("*").alias("n"))


@query("op_stream_stateful", "select user_id, max(n) as n from (select user_id, count(*) over (partition by user_id) as n from events) x group by user_id")
def _(spark, d):
    """Events of each user so far, kept as state and told with each batch; the greatest is the whole."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def count(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(map(len, frames))
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    told = events_stream(spark, d).select("user_id", "event_id").groupBy("user_id").applyInPandasWithState(count, "user_id bigint, n bigint", "n bigint", "append", GroupStateTimeout.NoTimeout)
    return drained(told).groupBy("user_id").agg(F.max("n").alias("n"))


def detect_stream(stream: DataFrame, db: Database, rel: str, rule: HybridRule) -> DataFrame:
    """Violations that the rows of a stream of one relation bring, as signed rows: each batch is an update to all that came before.

    What came before is the relation in `db` and the earlier batches, kept next to the checkpoints. A batch that is run again
    overwrites its own folders, so nothing is told twice.
    """
    spark = stream.sparkSession
    path = scratch(spark)
    before = db.relations[rel]

    def put(batch: DataFrame, number: int) -> None:
        rows = batch.select(*before.columns)
        rows.write.mode("overwrite").parquet(f"{path}/seen/batch={number}")
        now = spark.read.schema(before.schema).parquet(f"{path}/seen/batch={number}")
        earlier = before
        for i in range(number):
            earlier = earlier.unionByName(spark.read.schema(before.schema).parquet(f"{path}/seen/batch={i}"))
        known = Database(dict(db.relations) | {rel: earlier}, db.orders, db.ranked, db.matches, db.edges, db.vertices, db.strengths, db.predictions)
        detect_incremental(known, rule, inserted={rel: now}).write.mode("overwrite").parquet(f"{path}/out/batch={number}")

    run = stream.writeStream.option("checkpointLocation", f"{path}/state").trigger(availableNow=True).foreachBatch(put).start()
    run.awaitTermination()
    return spark.read.parquet(f"{path}/out").drop("batch")


WATCHED = parse_rule("stream_fd: person_v(t) & person_v(s) & t.eid = s.eid & t.status = s.status -> t.home = s.home")


@query("det_stream_rule", with_fixtures(to_sql(WATCHED, "duck"), "person_v"))
def _(spark, d):
    """Persons come in batches of a file each; violations told by the stream, those taken back left out, are those of the whole."""
    people = fixture(spark, d, "person_v")
    kept = stored(people.repartition(3, "tid"))
    stream = spark.readStream.schema(people.schema).option("maxFilesPerTrigger", 1).parquet(kept.stored_at)
    told = detect_stream(stream, Database({"person_v": people.where("false")}), "person_v", WATCHED)
    return told.groupBy("tids").agg(F.sum(F.expr("case when sign = '+' then 1 else -1 end")).alias("n")).where("n > 0").select(F.col("tids")[0].alias("t_tid"), F.col("tids")[1].alias("s_tid"))


@query("op_stream_late", "select date_trunc('hour', ts) as slot, count(*) as n from events where event_id <= (select max(event_id) from events) group by 1")
def _(spark, d):
    """Late rows: the stream comes in one file and nothing is later than its watermark, so none may be dropped."""
    w = events_stream(spark, d).withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return drained(w, "complete").select(F.col("w.start").cast("timestamp_ntz").alias("slot"), "n")
