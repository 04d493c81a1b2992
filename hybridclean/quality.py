"""Quality assessment: templates of checks, evaluated together in one aggregate over each relation."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Check:
    """good: SQL that says whether a row is good; dimension: completeness, timeliness, validity or consistency."""

    attr: str
    dimension: str
    good: str


def null_check(attr: str) -> Check:
    return Check(attr, "completeness", f"`{attr}` is not null")


def range_check(attr: str, low, high) -> Check:
    return Check(attr, "validity", f"`{attr}` between {low} and {high}")


def pattern_check(attr: str, pattern: str) -> Check:
    return Check(attr, "validity", f"regexp_like(`{attr}`, '{pattern}')")


def fresh_check(attr: str, least) -> Check:
    return Check(attr, "timeliness", f"`{attr}` >= {least}")


def rule_check(attr: str, sql: str) -> Check:
    return Check(attr, "consistency", sql)


@dataclass(frozen=True)
class UniqueCheck:
    attr: str
    dimension: str = "validity"


@dataclass(frozen=True)
class RefCheck:
    """Values must be found in `values`, a frame of one column."""

    attr: str
    values: DataFrame
    dimension: str = "consistency"


def assess(df: DataFrame, checks: list) -> DataFrame:
    """(attr, dimension, good, rows, score): how many rows pass each check; a null passes only where the check says so."""
    simple = [c for c in checks if isinstance(c, Check)]
    for i, c in enumerate(c for c in checks if isinstance(c, RefCheck)):
        known = c.values.select(F.col(c.values.columns[0]).alias(f"__r{i}")).distinct()
        df = df.join(known, F.col(c.attr) == F.col(f"__r{i}"), "left")
        simple.append(Check(c.attr, c.dimension, f"__r{i} is not null"))
    parts = []
    if simple:
        one = df.agg(F.count("*").alias("rows"), *(F.count_if(F.expr(c.good)).alias(f"g{i}") for i, c in enumerate(simple)))
        rows = F.array(*(F.struct(F.lit(c.attr).alias("attr"), F.lit(c.dimension).alias("dimension"), F.col(f"g{i}").alias("good"), "rows") for i, c in enumerate(simple)))
        parts.append(one.select(F.explode(rows).alias("r")).select("r.*"))
    for c in checks:
        if isinstance(c, UniqueCheck):  # rows whose value is theirs alone, by counts
            n = df.groupBy(c.attr).agg(F.count("*").alias("n"))
            parts.append(n.agg(F.coalesce(F.sum(F.when((F.col("n") == 1) & F.col(c.attr).isNotNull(), 1).otherwise(0)), F.lit(0)).cast("bigint").alias("good"), F.coalesce(F.sum("n"), F.lit(0)).alias("rows")).select(F.lit(c.attr).alias("attr"), F.lit(c.dimension).alias("dimension"), "good", "rows"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.withColumn("score", F.when(F.col("rows") > 0, F.round(F.col("good") / F.col("rows"), 6)))
