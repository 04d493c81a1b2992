"""Connected components of an edge table: the symmetric and transitive closure of match facts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .session import cut_lineage, short_plans


def entity_closure(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 60) -> DataFrame:
    """(node, rep) for every node of an edge, rep being the smallest node of its component.

    Star contraction: each round hangs every node of a neighbourhood under the neighbourhood's least
    node, first over all edges, then over those to smaller nodes, until the edge set is a set of stars.
    Rounds are logarithmic in the diameter. Minima combine map-side, so a hub costs one row per task, and
    AQE splits the hub's rows in the join back. Edges with a null end and loops are ignored; an edge table
    without others gives an empty result. Every round is checkpointed reliably.
    """
    now = edges.select(F.col(src).alias("a"), F.col(dst).alias("b")).where("a is not null and b is not null and a <> b")
    now = cut_lineage(now.select(F.greatest("a", "b").alias("v"), F.least("a", "b").alias("u")).distinct())
    seen = None
    for _ in range(max_rounds):
        with short_plans(edges.sparkSession):
            total = now.agg(F.count("*"), F.sum(F.xxhash64("v", "u").cast("decimal(38,0)"))).first()
        if total == seen or total[0] == 0:
            break
        seen = total
        both = now.unionByName(now.select(F.col("u").alias("v"), F.col("v").alias("u")))
        low = both.groupBy("v").agg(F.least(F.min("u"), F.col("v")).alias("m"))
        # larger neighbours of each node go under the least node around it
        large = both.join(low, "v").where("u > v").select(F.col("u").alias("v"), F.col("m").alias("u")).distinct()
        # then each node and its smaller neighbours go under the least of these
        least = large.groupBy("v").agg(F.min("u").alias("m"))
        small = (
            large.join(least, "v")
            .select(F.col("u").alias("v"), F.col("m").alias("u"))
            .where("v <> u")
            .unionByName(least.select("v", F.col("m").alias("u")))
            .distinct()
        )
        now = cut_lineage(small)
    else:
        raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
    reps = now.groupBy("v").agg(F.min("u").alias("rep"))
    return reps.select(F.col("v").alias("node"), "rep").unionByName(reps.select(F.col("rep").alias("node"), "rep").distinct())
