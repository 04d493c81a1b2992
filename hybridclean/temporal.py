"""Temporal orders on cells: from stamps, closed, checked, ranked, and the current values they imply."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .session import cut_lineage


def orders_from_time(df: DataFrame, stamps: DataFrame, scope: str = "eid") -> DataFrame:
    """(lo, hi, strict) inside one value of `scope`; stamps: (tid, ts). No pair of a row with itself."""
    s = df.select("tid", scope).join(stamps.select("tid", "ts"), "tid")
    a = s.select(scope, F.col("tid").alias("lo"), F.col("ts").alias("ta"))
    b = s.select(scope, F.col("tid").alias("hi"), F.col("ts").alias("tb"))
    return a.join(b, scope).where("lo <> hi and ta <= tb").select("lo", "hi", (F.col("ta") < F.col("tb")).alias("strict"))


def close_orders(pairs: DataFrame, max_rounds: int = 30) -> DataFrame:
    """Transitive closure; a chain with a strict step is strict. No reflexive pairs.

    Where no node has two successors or two predecessors, places along the chains give all pairs in one join, and nothing but
    the steps is stored; other orders are closed by doubling.
    """
    now = cut_lineage(pairs.groupBy("lo", "hi").agg(F.max("strict").alias("strict")))
    steps = now.where("lo is not null and hi is not null and lo <> hi")
    twice = [steps.groupBy(end).agg(F.count("*").alias("n")).where("n > 1").limit(1).count() for end in ("lo", "hi")]
    if not any(twice) and now.where("lo is null or hi is null or strict is null or lo = hi").limit(1).count() == 0:
        places = chain_places(steps)
        if places is not None:
            a, b = (places.select("head", F.col("node").alias(end), F.col("place").alias(f"p_{end}"), F.col("hard").alias(f"h_{end}")) for end in ("lo", "hi"))
            return a.join(b, "head").where("p_lo < p_hi").select("lo", "hi", F.expr("h_lo < h_hi").alias("strict"))
    seen = None
    for _ in range(max_rounds):
        size = now.agg(F.count("*"), F.count_if("strict")).first()
        if size == seen:
            break
        seen = size
        a, b = now.alias("a"), now.alias("b")
        more = a.join(b, F.col("a.hi") == F.col("b.lo")).select(F.col("a.lo").alias("lo"), F.col("b.hi").alias("hi"), F.expr("a.strict or b.strict").alias("strict"))
        now = cut_lineage(now.unionByName(more).where("lo <> hi").groupBy("lo", "hi").agg(F.max("strict").alias("strict")))
    else:
        raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
    return now


def chain_places(steps: DataFrame) -> DataFrame | None:
    """(node, head, place, hard): the first node of each node's chain, and how many steps and strict steps lead there; None if steps go round.

    Pointers to an earlier node of the chain double their length each round, so rounds are logarithmic and rows stay those of the nodes.
    """
    nodes = steps.select(F.col("lo").alias("node")).unionByName(steps.select(F.col("hi").alias("node"))).distinct()
    into = steps.select(F.col("hi").alias("node"), F.col("lo").alias("up"), F.col("strict").cast("bigint").alias("hard"))
    now = cut_lineage(nodes.join(into, "node", "left").select("node", "up", F.coalesce("up", "node").alias("head"), F.when(F.col("up").isNull(), 0).otherwise(1).cast("bigint").alias("place"), F.coalesce("hard", F.lit(0).cast("bigint")).alias("hard")).drop("up"))
    first = cut_lineage(now.where("node = head").select("node"))
    for _ in range(now.count().bit_length() + 1):
        far = now.select(F.col("node").alias("head"), F.col("head").alias("h"), F.col("place").alias("p"), F.col("hard").alias("s"))
        open_ends = now.join(first.select(F.col("node").alias("head")), "head", "left_anti").limit(1).count()
        if not open_ends:
            return now
        now = cut_lineage(now.join(far, "head").select("node", F.col("h").alias("head"), (F.col("place") + F.col("p")).alias("place"), (F.col("hard") + F.col("s")).alias("hard")))
    return None


def order_conflicts(pairs: DataFrame) -> DataFrame:
    """(a, b) ordered both ways with a strict step in one."""
    p = pairs.select(F.col("lo"), F.col("hi"), F.col("strict"))
    q = pairs.select(F.col("lo").alias("hi"), F.col("hi").alias("lo"), F.col("strict").alias("back"))
    return p.join(q, ["lo", "hi"]).where("lo < hi and (strict or back)").select(F.col("lo").alias("a"), F.col("hi").alias("b"))


def current_values(df: DataFrame, pairs: DataFrame, attr: str, scope: str = "eid") -> DataFrame:
    """(scope, value, tops): the value of the cells that no strictly later cell dominates; of several the least, with their number."""
    known = df.where(F.col(attr).isNotNull()).select("tid", scope, attr)
    dominated = pairs.where("strict").join(known.select(F.col("tid").alias("hi")), "hi").select(F.col("lo").alias("tid")).distinct()
    top = known.join(dominated, "tid", "left_anti")
    return top.groupBy(scope).agg(F.min(attr).alias("value"), F.count_distinct(attr).alias("tops"))


def stale_cells(df: DataFrame, pairs: DataFrame, attr: str) -> DataFrame:
    """(tid) of cells with a different value strictly later."""
    v = df.select("tid", attr)
    met = pairs.where("strict").join(v.withColumnsRenamed({"tid": "lo", attr: "a"}), "lo").join(v.withColumnsRenamed({"tid": "hi", attr: "b"}), "hi")
    return met.where("a <> b").select(F.col("lo").alias("tid")).distinct()


class RankModel:
    """Pairwise ranker: a creator learns from known orders, a critic extends and corrects its training pairs.

    Features of a cell are numeric context columns and the frequency of its value. The creator fits a logistic model of
    feature differences; the critic takes predictions above `tau`, drops those that contradict known pairs or each other,
    and adds the rest. Fitted on the driver from a bounded sample of pairs (`most`, chosen by hash).
    """

    def __init__(self, attr: str, context: list[str], tau: float = 0.9, rounds: int = 3, most: int = 20_000):
        self.attr, self.context, self.tau, self.rounds, self.most = attr, context, tau, rounds, most
        self.weights: list[float] = [0.0] * (len(context) + 1)

    def cells(self, df: DataFrame, scope: str) -> DataFrame:
        share = df.groupBy(self.attr).agg(F.count("*").alias("__n"))
        return df.where(F.col(self.attr).isNotNull()).join(share, self.attr).select("tid", F.col(scope).alias("scope"), *(F.coalesce(F.col(c).cast("double"), F.lit(0.0)).alias(f"f{i}") for i, c in enumerate(self.context)), F.log("__n").alias(f"f{len(self.context)}"))

    def pairs(self, df: DataFrame, scope: str = "eid") -> DataFrame:
        c = self.cells(df, scope)
        a, b = c.alias("a"), c.alias("b")
        n = len(self.context) + 1
        return a.join(b, F.expr("a.scope = b.scope and a.tid <> b.tid")).select(F.col("a.tid").alias("lo"), F.col("b.tid").alias("hi"), *(F.expr(f"b.f{i} - a.f{i}").alias(f"d{i}") for i in range(n)))

    def score(self, pairs: DataFrame) -> DataFrame:
        z = sum((F.col(f"d{i}") * w for i, w in enumerate(self.weights)), F.lit(0.0))
        return pairs.select("lo", "hi", (1 / (1 + F.exp(-F.greatest(F.lit(-30.0), F.least(F.lit(30.0), z))))).alias("confidence"))

    def fit(self, df: DataFrame, known: DataFrame, scope: str = "eid") -> RankModel:
        import numpy as np

        pairs = cut_lineage(self.pairs(df, scope))
        strict = known.where("strict").select("lo", "hi").distinct()
        train = strict
        n = len(self.weights)
        for _ in range(self.rounds):
            rows = pairs.join(train, ["lo", "hi"])
            below = min((1 << 63) - 1, -(1 << 63) + (self.most << 64) // max(1, rows.count()))
            got = rows.where(F.xxhash64("lo", "hi") <= below).orderBy("lo", "hi").select(*(f"d{i}" for i in range(n))).toPandas().to_numpy(float)
            if not len(got):
                return self
            scale = np.abs(got).mean(0) + 1e-9
            w = np.zeros(n)
            for _ in range(200):  # antisymmetric logistic: every pair is positive, its mirror image negative
                p = 1 / (1 + np.exp(-np.clip(got / scale @ w, -30, 30)))
                w += 0.5 * ((1 - p) @ (got / scale) / len(got) - 1e-3 * w)
            self.weights = (w / scale).tolist()
            sure = self.score(pairs).where(F.col("confidence") >= self.tau).select("lo", "hi")
            sure = sure.join(strict.select(F.col("hi").alias("lo"), F.col("lo").alias("hi")), ["lo", "hi"], "left_anti")
            train = cut_lineage(strict.unionByName(sure).distinct())
        return self

    def predict_pairs(self, df: DataFrame, scope: str = "eid", threshold: float = 0.5) -> DataFrame:
        """(attr, lo, hi, strict, confidence) where hi is ranked later."""
        return self.score(self.pairs(df, scope)).where(F.col("confidence") > threshold).select(F.lit(self.attr).alias("attr"), "lo", "hi", (F.col("confidence") >= self.tau).alias("strict"), "confidence")
