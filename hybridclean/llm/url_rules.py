"""URL filter: host-suffix and path-prefix expressions, equi-joined on short digest prefixes.

Main path: DataFrame functions only. Each distinct URL is expanded into the expressions that a rule could be
written as (no deeper than the deepest rule, which loses nothing), each expression is hashed, joined to the
rules on the first hexadecimal digits of its digest, confirmed by the full digest, and the longest rule wins.
Rules of equal length: block goes before allow.

Defined results: a null URL or one without "://" has empty host and path, fits no rule and gets the default
verdict; repeated URLs are judged once and each row keeps its own result; an empty table gives an empty one;
extra columns are not read, so clashing names cannot matter. The rule table is a parameter; it is broadcast
only up to `BROADCAST_RULES` rows and joined by shuffle beyond.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import table

#: Fixed values of the query: (verdict, host, path).
RULES = [("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/")]
PREFIX_DIGITS = 8
BROADCAST_RULES = 10_000
LOWER = ("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def host_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.length(url))).otherwise("")
    return F.translate(F.regexp_extract(rest, r"(?s)\A([^/?#]*)", 1), *LOWER)


def path_of(url: Column) -> Column:
    rest = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.length(url))).otherwise("")
    return F.regexp_extract(rest, r"(?s)\A[^/?#]*([^?#]*)", 1)


def rule_frame(spark: SparkSession, rules) -> DataFrame:
    """rule text, verdict, digest and its prefix; a rule's path must begin and end with a slash."""
    for verdict, host, path in rules:
        if verdict not in ("block", "allow") or not host or not (path.startswith("/") and path.endswith("/")):
            raise ValueError(f"not a rule: {(verdict, host, path)}")
    rows = spark.createDataFrame([(v, h + p) for v, h, p in rules], "verdict string, rule string")
    return rows.withColumn("digest", F.sha2("rule", 256)).withColumn("prefix", F.substring("digest", 1, PREFIX_DIGITS))


def judge_urls(urls: DataFrame, rules=None, url: str = "url", default: str = "allow") -> DataFrame:
    """The frame's columns with `host`, `path`, `rule` and `verdict` set."""
    rules = RULES if rules is None else rules
    spark = urls.sparkSession
    known = rule_frame(spark, rules)
    if len(rules) <= BROADCAST_RULES:
        known = F.broadcast(known)
    labels = max([h.count(".") + 1 for _, h, _ in rules], default=0)
    slashes = max([p.count("/") for _, _, p in rules], default=0)
    each = urls.select(F.col(url).alias("__url")).where(F.col("__url").isNotNull()).distinct()
    each = each.select("__url", F.split(host_of(F.col("__url")), r"\.").alias("__h"), F.split(path_of(F.col("__url")), "/").alias("__p"))
    # the last 1..labels parts of the host; the first 1..slashes pieces of the path, each up to its slash
    hosts = each.select("__url", "__p", F.explode(F.expr(f"transform(sequence(1, least({labels}, size(__h))), i -> concat_ws('.', slice(__h, size(__h) - i + 1, i)))")).alias("__host")) if labels else None
    if hosts is None:
        fits = each.select("__url", F.lit(None).cast("string").alias("__rule"), F.lit(None).cast("string").alias("__verdict")).limit(0)
    else:
        told = hosts.where(f"size(__p) > 1 and {slashes} > 0").select(
            "__url",
            F.explode(F.expr(f"transform(sequence(1, least({slashes}, size(__p) - 1)), i -> concat(__host, concat_ws('/', slice(__p, 1, i)), '/'))")).alias("__said"),
        )
        told = told.withColumn("__digest", F.sha2("__said", 256)).withColumn("__prefix", F.substring("__digest", 1, PREFIX_DIGITS))
        met = told.join(known, F.col("__prefix") == F.col("prefix")).where(F.col("__digest") == F.col("digest"))
        best = F.max_by(F.struct("rule", "verdict"), F.struct(F.length("rule"), F.col("verdict") == "block", F.col("rule")))
        fits = met.groupBy("__url").agg(best.alias("b")).select("__url", F.col("b.rule").alias("__rule"), F.col("b.verdict").alias("__verdict"))
    out = urls.join(fits, F.col(url) == F.col("__url"), "left")
    return out.withColumns(
        {
            "host": F.coalesce(host_of(F.col(url)), F.lit("")),
            "path": F.coalesce(path_of(F.col(url)), F.lit("")),
            "rule": F.col("__rule"),
            "verdict": F.coalesce(F.col("__verdict"), F.lit(default)),
        }
    ).drop("__url", "__rule", "__verdict")


def op9_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return judge_urls(pages).select("page_id", "host", "path", "rule", "verdict")


OP9_SQL = r"""
with u as (select page_id, case when position('://' in url) > 0 then substr(url, position('://' in url) + 3) else '' end as rest from pages),
parts as (select page_id, translate(regexp_extract(coalesce(rest, ''), '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host,
  regexp_extract(coalesce(rest, ''), '^[^/?#]*([^?#]*)', 1) as path from u),
found as (select page_id, host, path, case
  when (host = 'example.net' or host like '%.example.net') and starts_with(path, '/en/') then 'example.net/en/'
  when (host = 'example.com' or host like '%.example.com') and starts_with(path, '/de/') then 'example.com/de/'
  when (host = 'org' or host like '%.org') and starts_with(path, '/fr/') then 'org/fr/'
  when (host = 'net' or host like '%.net') and starts_with(path, '/') then 'net/' end as rule from parts)
select page_id, host, path, rule, case when rule is null or rule in ('example.net/en/', 'org/fr/') then 'allow' else 'block' end as verdict from found
"""
