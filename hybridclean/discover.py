"""Rule discovery: predicate masks of row pairs, level-wise search, top-k, sampling, increments, and their measures.

Two back ends. Equality-only candidates on all rows come from group counts, without pairs. General candidates come from
an evidence table: pairs of a deterministic sample, each a bit mask of the predicates it satisfies, counted by mask.
Only masks with their counts, rules and measures reach the driver.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .rules.ast import Cmp, HybridRule, Rel, from_fd
from .session import stored


@dataclass(frozen=True)
class Config:
    support: float = 1e-8
    confidence: float = 0.9
    longest: int = 3
    targets: tuple[str, ...] = ()


@dataclass
class Mined:
    rule: HybridRule
    support: float
    confidence: float

    def key(self) -> tuple:
        return (tuple(p.a for p in self.rule.body), self.rule.head.a)


def pair_condition(p: Cmp) -> str:
    return f"coalesce(t.{p.a} {p.op} s.{p.b}, false)"


def predicate_space(df: DataFrame, attrs: list[str], comparisons: tuple[str, ...] = ()) -> list[Cmp]:
    """Equality on every attribute, and < on the attributes named."""
    have = dict(df.dtypes)
    return [Cmp("t", a, "=", "s", a) for a in attrs if a in have] + [Cmp("t", a, "<", "s", a) for a in comparisons]


def sample(df: DataFrame, ratio: float, seed: int = 0) -> DataFrame:
    """Rows whose hash falls into the ratio: deterministic, the same on every partitioning."""
    return df.where(F.pmod(F.xxhash64(F.lit(seed), "tid"), F.lit(1_000_000)) < int(ratio * 1_000_000))


def evidence(df: DataFrame, space: list[Cmp], blocks: int = 4) -> DataFrame:
    """(mask, n): how many ordered pairs of different rows satisfy exactly the predicates of the mask's bits.

    Pairs are made of distinct combinations of the values compared, weighted by their rows (`tid` names a row), inside a grid
    of blocks by an equi-join on the cell, so no task sees the whole product.
    """
    if len(space) > 62:
        raise ValueError("at most 62 predicates in one mask")
    cols = sorted({c for p in space for c in (p.a, p.b)})
    kinds = df.groupBy(*cols).agg(F.count("*").alias("__n"))
    block = F.pmod(F.xxhash64(*cols), F.lit(blocks)).cast("int")
    grid = F.sequence(F.lit(0), F.lit(blocks - 1))
    a = kinds.select(F.struct("__n", *cols).alias("t"), F.explode(F.transform(grid, lambda x: block * blocks + x)).alias("cell"))
    b = kinds.select(F.struct("__n", *cols).alias("s"), F.explode(F.transform(grid, lambda x: x * blocks + block)).alias("cell"))
    mask = " + ".join(f"case when {pair_condition(p)} then {1 << i}L else 0L end" for i, p in enumerate(space))
    pairs = F.expr("t.__n * (s.__n - if(t <=> s, 1L, 0L))").alias("n")
    return a.join(b, "cell").select(F.expr(mask).alias("mask"), pairs).where("n > 0").groupBy("mask").agg(F.sum("n").alias("n"))


def minimal_covers(masks: list[int], width: int, longest: int = 4) -> list[frozenset[int]]:
    """Minimal sets of predicates that meet the complement of every mask: the denials that hold."""
    full = (1 << width) - 1
    need = sorted({full & ~m for m in masks}, key=int.bit_count)
    out: list[frozenset[int]] = []
    for size in range(1, longest + 1):
        for c in combinations(range(width), size):
            bits = sum(1 << i for i in c)
            if any(o <= set(c) for o in out):
                continue
            if all(bits & n for n in need):
                out.append(frozenset(c))
    return out


class Counts:
    """Support and confidence of candidates from the masks on the driver."""

    def __init__(self, rows: list[tuple[int, int]], total: int):
        self.rows, self.total = rows, max(1, total)
        self.seen = 0

    def of(self, body: int, head: int) -> tuple[float, float]:
        self.seen += 1
        with_body = sum(n for m, n in self.rows if m & body == body)
        both = sum(n for m, n in self.rows if m & (body | head) == body | head)
        return both / self.total, both / with_body if with_body else 0.0


def search(counts: Counts, space: list[Cmp], cfg: Config) -> Iterator[tuple[tuple[int, ...], int, float, float]]:
    """(body, head, support, confidence) of minimal rules, level by level; supports prune, confident bodies are not grown."""
    heads = [i for i, p in enumerate(space) if p.op == "=" and (not cfg.targets or p.a in cfg.targets)]
    for h in heads:
        done: list[set[int]] = []
        level: list[tuple[int, ...]] = [()]
        for _ in range(cfg.longest):
            grown = []
            for body in level:
                for i in range(body[-1] + 1 if body else 0, len(space)):
                    p, own = space[i], {space[j].a for j in body}
                    if i == h or p.a in own or p.a == space[h].a:
                        continue
                    new = (*body, i)
                    if any(d <= set(new) for d in done):
                        continue
                    s, c = counts.of(sum(1 << j for j in new), 1 << h)
                    if s < cfg.support or s == 0:
                        continue
                    if c >= cfg.confidence:
                        done.append(set(new))
                        yield new, h, s, c
                    else:
                        grown.append(new)
            level = grown


def as_rule(rel: str, space: list[Cmp], body: tuple[int, ...], head: int) -> HybridRule:
    name = "_".join([*(space[i].a for i in body), "gives", space[head].a])
    return HybridRule(name, (Rel(rel, "t"), Rel(rel, "s")), tuple(space[i] for i in body), space[head])


def discover(df: DataFrame, rel: str, space: list[Cmp], cfg: Config = Config()) -> list[Mined]:
    """All minimal rules over the space above the thresholds, from the evidence of the rows given."""
    rows = [(r.mask, r.n) for r in evidence(df, space).collect()]
    counts = Counts(rows, sum(n for _, n in rows))
    return [Mined(as_rule(rel, space, b, h), s, c) for b, h, s, c in search(counts, space, cfg)]


def group_measures(df: DataFrame, attrs: list[str], asked: list[tuple[tuple[str, ...], str]]) -> dict[tuple, tuple[int, int]]:
    """(premise pairs, satisfied pairs) of dependencies (body, head), all from one aggregate over grouping sets."""
    if not asked:
        return {}
    sets = sorted({tuple(sorted((*body, head))) for body, head in asked})
    # a set's number in place of a grouping id, which would mix up nulls of the data and of other sets
    number = {s: i for i, s in enumerate(sets)}
    parts = F.array(*(F.struct(F.lit(i).alias("g"), *((F.col(a) if a in s else F.lit(None).cast(df.schema[a].dataType)).alias(a) for a in attrs), F.expr(" and ".join(f"{a} is not null" for a in s)).alias("known")) for s, i in number.items()))
    cells = stored(df.select(F.explode(parts).alias("r")).select("r.*").where("known").groupBy("g", *attrs).agg(F.count("*").alias("n")))
    pairs = "cast(cast(n as decimal(19,0)) * (n - 1) as decimal(38,0))"
    rows = None
    for i, (body, head) in enumerate(asked):
        own = cells.where(F.col("g") == number[tuple(sorted((*body, head)))])
        per = own.groupBy(*body).agg(F.sum("n").alias("n"), F.sum(F.expr(pairs)).alias("same"))
        one = per.agg(F.sum(F.expr(pairs)).alias("premise"), F.sum("same").alias("both")).select(F.lit(i).alias("i"), "premise", "both")
        rows = one if rows is None else rows.unionByName(one)
    return {asked[r.i]: (int(r.premise or 0), int(r.both or 0)) for r in rows.collect()}


def discover_groups(df: DataFrame, rel: str, attrs: list[str], cfg: Config = Config()) -> list[Mined]:
    """Minimal dependencies over all rows by group counts: one aggregate for each level; what lacks support is not grown."""
    n = df.count()
    out: list[Mined] = []
    done: dict[str, list[set]] = {a: [] for a in attrs}  # confident or hopeless: no superset is asked for
    for size in range(1, cfg.longest + 1):
        asked = [(body, h) for body in combinations(attrs, size) for h in attrs if h not in body and (not cfg.targets or h in cfg.targets) and not any(d <= set(body) for d in done[h])]
        for (body, h), (premise, both) in sorted(group_measures(df, attrs, asked).items()):
            s, c = both / max(1, n * (n - 1)), both / premise if premise else 0.0
            if s < cfg.support or both == 0:
                done[h].append(set(body))
            elif c >= cfg.confidence:
                done[h].append(set(body))
                out.append(Mined(from_fd("_".join([*body, "gives", h]), rel, list(body), h), s, c))
    return out


def constant_rules(df: DataFrame, attrs: list[str], least_rows: int, confidence: float) -> DataFrame:
    """(body, value, head, told, rows, confidence): values of one attribute that settle another, from one aggregate over all pairs of attributes.

    Rows with a null in either do not count. The result is bounded by the distinct values that reach `least_rows`.
    """
    text = {a: F.col(a).cast("string") for a in attrs}
    pairs = F.array(*(F.struct(F.lit(a).alias("body"), text[a].alias("value"), F.lit(b).alias("head"), text[b].alias("told")) for a in attrs for b in attrs if a != b))
    n = df.select(F.explode(pairs).alias("r")).select("r.*").where("value is not null and told is not null").groupBy("body", "value", "head", "told").agg(F.count("*").alias("n"))
    best = n.groupBy("body", "value", "head").agg(F.sum("n").alias("rows"), F.max(F.struct("n", "told")).alias("m"))
    return best.where(f"rows >= {least_rows} and m.n / rows >= {confidence}").select("body", "value", "head", F.col("m.told").alias("told"), "rows", F.round(F.col("m.n") / F.col("rows"), 6).alias("confidence"))


def estimated_pairs(n: int, kinds: int) -> int:
    """Combinations that an evidence job would pair: what decides whether to sample."""
    return min(n, kinds) ** 2


def gated(df: DataFrame, attrs: list[str], most: int = 10**9, ratio: float = 0.1) -> tuple[DataFrame, bool]:
    """The rows to mine, and whether they are a sample: one is taken only if the estimated work passes `most`."""
    r = df.agg(F.count("*").alias("n"), F.approx_count_distinct(F.struct(*attrs)).alias("k")).first()
    costly = estimated_pairs(r.n, r.k) > most
    return (sample(df, ratio) if costly else df), costly


def transfer_slack(rows: int, ratio: float, candidates: int, rounds: int, delta: float = 0.05) -> float:
    """How much thresholds must give way on samples so that no rule of the whole is lost, with probability 1 - delta."""
    return deviation(max(2, int(rows * ratio)), delta / max(1, rounds), candidates)


def feedback_round(found: list[Mined], model: PreferenceModel, flagged: dict[str, DataFrame], verdicts: DataFrame) -> list[tuple[Mined, float]]:
    """Rules by how many of the cells they flag (rule name to (tid)) people confirm (tid, is_error); the preference model learns from it."""
    out = []
    for m in found:
        cells = flagged[m.rule.name].select("tid").distinct().join(verdicts, "tid")
        r = cells.agg(F.count("*").alias("n"), F.count_if("is_error").alias("k")).first()
        out.append((m, r.k / r.n if r.n else 0.0))
    model.partial_fit([(m, int(share >= 0.5)) for m, share in out])
    return sorted(out, key=lambda x: (-x[1], x[0].rule.name))


def bootstrap(df: DataFrame, rel: str, attrs: list[str], cfg: Config, clean, most: int = 10) -> tuple[list[Mined], DataFrame, int]:
    """Mine, clean with what was mined, mine again, until no new rule comes; `clean(df, rules)` gives the cleaner rows. Raises if it does not end."""
    known: dict[tuple, Mined] = {}
    for cycle in range(1, most + 1):
        fresh = [m for m in discover_groups(df, rel, attrs, cfg) if m.key() not in known]
        if not fresh:
            return list(known.values()), df, cycle
        known |= {m.key(): m for m in fresh}
        df = stored(clean(df, [m.rule for m in known.values()]))
    raise RuntimeError(f"still new rules after {most} cycles")


@dataclass
class Weights:
    support: float = 0.3
    confidence: float = 0.5
    preference: float = 0.1
    unexpected: float = 0.1


def unexpectedness(rule: HybridRule, known: list[HybridRule]) -> float:
    """1 less the greatest Jaccard similarity of its predicates with a known rule."""
    own = {*rule.body, rule.head}
    return 1 - max((len(own & {*k.body, k.head}) / len(own | {*k.body, k.head}) for k in known), default=0.0)


def score(m: Mined, w: Weights, known: list[HybridRule] = (), preference=lambda r: 0.0) -> float:
    scaled = 1 + math.log10(max(m.support, 1e-8)) / 8
    return w.support * scaled + w.confidence * m.confidence + w.preference * preference(m.rule) + w.unexpected * unexpectedness(m.rule, list(known))


class AnytimeMiner:
    """Best rules on demand: a queue of bodies by the greatest score their rules could reach."""

    def __init__(self, counts: Counts, rel: str, space: list[Cmp], cfg: Config = Config(), weights: Weights = Weights(), known=(), preference=lambda r: 0.0):
        self.counts, self.rel, self.space, self.cfg, self.w = counts, rel, space, cfg, weights
        self.known, self.preference = list(known), preference
        self.open: list[tuple[float, tuple[int, ...], int]] = [(-math.inf, (), h) for h, p in enumerate(space) if p.op == "=" and (not cfg.targets or p.a in cfg.targets)]
        self.ready: list[tuple[float, str, Mined]] = []
        self.done: dict[int, list[set]] = {}
        self.given: list[Mined] = []

    def bound(self, support: float) -> float:
        return self.w.support * (1 + math.log10(max(support, 1e-8)) / 8) + self.w.confidence + self.w.preference + self.w.unexpected

    def _grow(self) -> None:
        _, body, h = heapq.heappop(self.open)
        for i in range(body[-1] + 1 if body else 0, len(self.space)):
            if i == h or self.space[i].a in {self.space[j].a for j in (*body, h)}:
                continue
            new = (*body, i)
            s, c = self.counts.of(sum(1 << j for j in new), 1 << h)
            if s < self.cfg.support or s == 0 or any(d < set(new) for d in self.done.get(h, [])):
                continue
            if c >= self.cfg.confidence:
                self.done.setdefault(h, []).append(set(new))
                m = Mined(as_rule(self.rel, self.space, new, h), s, c)
                heapq.heappush(self.ready, (-score(m, self.w, self.known, self.preference), m.rule.name, m))
            elif len(new) < self.cfg.longest:
                heapq.heappush(self.open, (-self.bound(s), new, h))

    def next_batch(self, k: int) -> list[Mined]:
        """The k best rules not yet given; only as much of the lattice is opened as that takes."""
        out: list[Mined] = []
        while len(out) < k:
            while self.open and (not self.ready or -self.open[0][0] >= -self.ready[0][0]):
                self._grow()
            if not self.ready:
                break
            m = heapq.heappop(self.ready)[2]
            if not any(set(o.rule.body) < set(m.rule.body) and o.rule.head == m.rule.head for o in [*self.given, *(r[2] for r in self.ready)]):
                out.append(m)
                self.given.append(m)
        return out


def discover_topk(df: DataFrame, rel: str, space: list[Cmp], k: int, cfg: Config = Config(), **options) -> list[Mined]:
    rows = [(r.mask, r.n) for r in evidence(df, space).collect()]
    return AnytimeMiner(Counts(rows, sum(n for _, n in rows)), rel, space, cfg, **options).next_batch(k)


def diversify(cover: DataFrame, k: int) -> DataFrame:
    """(place, rule, gain): greedily the rule that covers most rows not yet covered; cover: (rule, tid). Ties: smaller rule."""
    left, rows = cover, []
    for i in range(k):
        best = left.groupBy("rule").agg(F.count_distinct("tid").alias("gain")).orderBy(F.desc("gain"), "rule").first()
        if best is None:
            break
        rows.append((i + 1, best.rule, best.gain))
        left = left.join(cover.where(F.col("rule") == best.rule).select("tid").distinct(), "tid", "left_anti")
    return cover.sparkSession.createDataFrame(rows, "place int, rule string, gain bigint")


def deviation(m: int, delta: float, candidates: int = 1) -> float:
    """How far a pair ratio of a sample of m rows lies from the whole's, with probability 1 - delta over all candidates."""
    return math.sqrt(math.log(2 * candidates / delta) / (2 * max(1, m // 2)))


def discover_sampled(df: DataFrame, rel: str, space: list[Cmp], cfg: Config = Config(), ratio: float = 0.1, rounds: int = 3, slack: float = 0.05) -> list[Mined]:
    """Rules found in most rounds on samples with relaxed confidence, then verified on all rows by group counts."""
    relaxed = Config(0.0, max(0.0, cfg.confidence - slack), cfg.longest, cfg.targets)
    votes: dict[tuple, int] = {}
    rules: dict[tuple, HybridRule] = {}
    for r in range(rounds):
        for m in discover(sample(df, ratio, r), rel, space, relaxed):
            votes[m.key()] = votes.get(m.key(), 0) + 1
            rules[m.key()] = m.rule
    from .rules.engine import Database, confidence

    db, out = Database({rel: df}), []
    for key, n in sorted(votes.items()):
        if 2 * n > rounds:
            s, c = confidence(db, rules[key])
            if s >= cfg.support and c >= cfg.confidence:
                out.append(Mined(rules[key], s, c))
    return out


@dataclass
class PreferenceModel:
    """A logistic scorer of rules from few labels; non-negative weights on support and confidence; retrained by more steps."""

    weights: list[float] = field(default_factory=lambda: [0.3, 0.5, 0.0, 0.1])
    steps: int = 200

    @staticmethod
    def features(m: Mined) -> list[float]:
        return [1 + math.log10(max(m.support, 1e-8)) / 8, m.confidence, -len(m.rule.body) / 4, 1.0 if m.rule.uses_model() else 0.0]

    def score(self, m: Mined) -> float:
        return 1 / (1 + math.exp(-sum(w * f for w, f in zip(self.weights, self.features(m), strict=True))))

    def partial_fit(self, rows: list[tuple[Mined, int]]) -> PreferenceModel:
        for _ in range(self.steps):
            for m, y in rows:
                e = y - self.score(m)
                self.weights = [w + 0.1 * e * f for w, f in zip(self.weights, self.features(m), strict=True)]
                self.weights[:2] = [max(0.0, w) for w in self.weights[:2]]
        return self


def correlated_predicates(masks: list[tuple[int, int]], width: int, target: int, least: float = 0.05) -> list[int]:
    """Predicates with a partial correlation to the target, from the covariance of their indicators over pairs."""
    import numpy as np

    n = np.array([c for _, c in masks], float)
    x = np.array([[m >> i & 1 for i in range(width)] for m, _ in masks], float)
    mean = (n @ x) / n.sum()
    cov = (x - mean).T @ ((x - mean) * n[:, None]) / n.sum()
    inverse = np.linalg.inv(cov + 1e-4 * np.eye(width))
    scale = np.sqrt(np.outer(np.diag(inverse), np.diag(inverse)))
    return [i for i in range(width) if i != target and abs(inverse[i, target]) / scale[i, target] > least]


def discover_polynomial(df: DataFrame, y: str, xs: list[str], degree: int = 2, keep: int = 3, penalty: float = 1e-6):
    """(terms, coefficients, greatest residual): trees rank the attributes, then a sparse linear model on their products."""
    from pyspark.ml.feature import PolynomialExpansion, VectorAssembler
    from pyspark.ml.regression import GBTRegressor, LinearRegression

    rows = df.select(*(F.col(c).cast("double").alias(c) for c in (y, *xs))).na.drop()
    wide = VectorAssembler(inputCols=xs, outputCol="raw").transform(rows)
    ranked = GBTRegressor(featuresCol="raw", labelCol=y, maxIter=5, maxDepth=4, seed=1).fit(wide).featureImportances
    best = sorted(range(len(xs)), key=lambda i: -ranked[i])[:keep]
    names = [xs[i] for i in sorted(best)]
    narrow = PolynomialExpansion(degree=degree, inputCol="sel", outputCol="features").transform(VectorAssembler(inputCols=names, outputCol="sel").transform(rows))
    model = LinearRegression(featuresCol="features", labelCol=y, regParam=penalty, elasticNetParam=1.0, maxIter=200, tol=1e-12).fit(narrow)
    worst = model.transform(narrow).agg(F.max(F.abs(F.col(y) - F.col("prediction")))).first()[0]
    return names, model.coefficients.toArray().tolist(), worst


def incremental_counts(state: DataFrame, delta: DataFrame, body: list[str], head: str) -> DataFrame:
    """Group counts after inserts: the stored counts (body, head, n) added to those of the new rows only."""
    new = delta.groupBy(*body, head).agg(F.count("*").alias("n"))
    return state.unionByName(new).groupBy(*body, head).agg(F.sum("n").alias("n"))
