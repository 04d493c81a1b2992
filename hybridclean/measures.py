"""Measures: precision and recall of found cells, fixes and pairs, gains, work of people, times."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def ratios(found: Column, wanted: Column, hit: Column) -> list[Column]:
    """precision, recall and their harmonic mean, rounded; null where there is nothing to divide by."""
    def over(a, b):
        return F.when(b > 0, F.round(a / b, 6))

    return [over(hit, found).alias("precision"), over(hit, wanted).alias("recall"), over(2.0 * hit, found + wanted).alias("f1")]


def prf(found: DataFrame, truth: DataFrame, keys: list[str]) -> DataFrame:
    """(found, wrong, hit, precision, recall, f1) of detected cells against all that are wrong."""
    f, w = found.select(*keys, F.lit(1).alias("__f")).distinct(), truth.select(*keys, F.lit(1).alias("__w")).distinct()
    n = f.join(w, keys, "full").agg(F.count("__f").alias("found"), F.count("__w").alias("wrong"), F.count(F.expr("__f * __w")).alias("hit"))
    return n.select("*", *ratios(F.col("found"), F.col("wrong"), F.col("hit")))


def prf_fix(fixes: DataFrame, wrong: DataFrame, keys: list[str], value: str = "value", true: str = "truth") -> DataFrame:
    """The same for corrections: a hit is a fix of a wrong cell that gives its true value; `wrong` holds keys and the truth."""
    f = fixes.select(*keys, F.col(value).alias("__f"))
    n = f.join(wrong.select(*keys, F.col(true).alias("__w")), keys, "full").agg(F.count("__f").alias("found"), F.count("__w").alias("wrong"), F.count_if(F.expr("__f = __w")).alias("hit"))
    return n.select("*", *ratios(F.col("found"), F.col("wrong"), F.col("hit")))


def prf_groups(df: DataFrame, found: list[str], wanted: list[str]) -> DataFrame:
    """Pairs of rows put together by `found` against those that belong together by `wanted`, from group sizes: no pair is made."""
    def pairs(keys):
        half = F.expr("cast(cast(n as decimal(19,0)) * (n - 1) / 2 as bigint)")
        return df.groupBy(*dict.fromkeys(keys)).agg(F.count("*").alias("n")).agg(F.coalesce(F.sum(half), F.lit(0)).alias("v")).first()["v"]

    a, b, both = pairs(found), pairs(wanted), pairs([*found, *wanted])
    n = df.sparkSession.createDataFrame([(a, b, both)], "found bigint, wrong bigint, hit bigint")
    return n.select("*", *ratios(F.col("found"), F.col("wrong"), F.col("hit")))


def gain(better: DataFrame, base: DataFrame, keys: list[str]) -> DataFrame:
    """The difference of f1 by keys."""
    return better.select(*keys, F.col("f1").alias("__a")).join(base.select(*keys, F.col("f1").alias("__b")), keys).select(*keys, F.round(F.coalesce("__a", F.lit(0.0)) - F.coalesce("__b", F.lit(0.0)), 6).alias("gain"))


def effort(asked_without: int, asked_with: int) -> float:
    """How many times fewer questions people get."""
    return asked_without / max(1, asked_with)


def timed(make: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Mean seconds of a full run into a sink that keeps nothing."""
    took = 0.0
    for _ in range(repeats):
        began = time.time()
        make().write.format("noop").mode("overwrite").save()
        took += time.time() - began
    return took / repeats


def speedup(seconds: dict[int, float]) -> dict[int, float]:
    """Speed-up over the fewest cores."""
    least = min(seconds)
    return {k: round(seconds[least] / v, 3) for k, v in sorted(seconds.items())}


def blocking_quality(candidates: DataFrame, truth: DataFrame, rows: int, keys: list[str] = ["a", "b"]) -> DataFrame:  # noqa: B006
    """(candidates, true_pairs, met, completeness, reduction): true pairs among the candidates, and the share of all pairs spared."""
    c, t = candidates.select(*keys, F.lit(1).alias("__c")).distinct(), truth.select(*keys, F.lit(1).alias("__t")).distinct()
    n = c.join(t, keys, "full").agg(F.count("__c").alias("candidates"), F.count("__t").alias("true_pairs"), F.count(F.expr("__c * __t")).alias("met"))
    total = rows * (rows - 1) / 2
    return n.select("*", F.when(F.col("true_pairs") > 0, F.round(F.col("met") / F.col("true_pairs"), 6)).alias("completeness"), F.round(1 - F.col("candidates") / F.lit(max(total, 1.0)), 6).alias("reduction"))
