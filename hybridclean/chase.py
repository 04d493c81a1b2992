"""Error correction as a chase: rules are applied to validated cells until nothing new follows.

State: validated cells (rel, tid, attr, value), entity groups (a, b), order pairs (attr, lo, hi, strict), pairs told apart.

The result is a function of the rules and the truth alone (Church-Rosser), whatever the order of rules, rounds, tasks or
partitions, because nothing is decided while deriving. A run derives all that follows: a cell may gather several values
and every one of them counts as a premise, so the least fixpoint is unique. Only then are disputes settled: given truth takes no
other value; candidates of models go to the strongest (ties: the smaller value); of contradictory order pairs the more
confident stays, of equally confident ones neither; other disputes go to the reviewer. What nobody settles is barred, and all is derived
again from the truth, until no dispute is left. Barred facts are never premises, so all fixes that stay are certain.

Rules are grouped by how they impute: logic, then values from the graph, then predictions, which fill only
cells that are still empty. A rule runs in a round only if a fact that it reads is new.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .closure import entity_closure
from .rules.ast import Cmp, Const, Corr, DiffEntity, HybridRule, Model, Order, PathMatch, PathValue, Predict, Rank, SameEntity, uses
from .rules.engine import Database, col, fd_shape, sql_literal, valuations, walk
from .session import cut_lineage
from .temporal import close_orders, order_conflicts

CELLS = "rel string, tid bigint, attr string, value string, rule string, round int, premises array<bigint>"
ORDERS = "attr string, lo bigint, hi bigint, strict boolean"
BARRED = "rel string, tid bigint, attr string, value string"
KEY = ["rel", "tid", "attr"]


@dataclass
class FixState:
    cells: DataFrame
    same: DataFrame  # a, b
    orders: DataFrame
    rejected: DataFrame  # BARRED: values that were not accepted
    reps: DataFrame | None = None  # (node, rep) of `same`, once computed
    diff: DataFrame | None = None  # a, b: entities told apart
    models: DataFrame | None = None  # model, a, b: pairs for which a rule says that a model holds
    multi: frozenset = frozenset()  # (rel, attr) with several candidate values while deriving


@dataclass
class ChaseResult:
    state: FixState
    rounds: int
    metrics: list[dict] = field(default_factory=list)
    truth: FixState | None = None
    disputes: int = 0

    def log(self) -> DataFrame:
        """Fixes by cell with the rule, the round and the rows that gave them; round 0 is the truth given."""
        return self.state.cells

    def explain(self, rel: str, tid: int, attr: str, depth: int = 5) -> list[tuple]:
        """(level, rel, tid, attr, value, rule) of a fix and, level by level, of the validated cells of the rows it rests on."""
        out, wanted = [], [(rel, tid, attr)]
        for level in range(depth):
            here = self.state.cells.where(" or ".join(f"(rel = {sql_literal(r)} and tid = {t}" + (f" and attr = {sql_literal(a)})" if a else ")") for r, t, a in wanted)).collect()
            out += [(level, r.rel, r.tid, r.attr, r.value, r.rule) for r in here]
            wanted = sorted({(r.rel, t, None) for r in here if r.round > 0 for t in r.premises or [] if t != r.tid})
            if not wanted:
                break
        return out


def cells_of(df: DataFrame, rel: str, attrs: list[str], rule: str = "truth") -> DataFrame:
    """(rel, tid, attr, value, rule, round) of the non-null cells."""
    pairs = F.explode(F.array(*(F.struct(F.lit(a).alias("attr"), F.col(a).cast("string").alias("value")) for a in attrs)))
    return df.select("tid", pairs.alias("c")).where("c.value is not null").select(F.lit(rel).alias("rel"), "tid", "c.attr", "c.value", F.lit(rule).alias("rule"), F.lit(0).alias("round"), F.lit(None).cast("array<bigint>").alias("premises"))


def init_truth(spark: SparkSession, cells: DataFrame, orders: DataFrame | None = None) -> FixState:
    none = spark.createDataFrame([], "rel string, tid bigint, attr string, value string")
    return FixState(cut_lineage(cells), spark.createDataFrame([], "a bigint, b bigint"), cut_lineage(orders) if orders is not None else spark.createDataFrame([], ORDERS), none)


def validated(db: Database, state: FixState) -> Database:
    """The relations with only validated cells showing; eid is the representative of the entity's group.

    A row stands once for each combination of the candidate values of its cells, of which there is one but where a dispute is open.
    """
    if state.reps is None:
        state.reps = cut_lineage(entity_closure(state.same, "a", "b"))
    out = {}
    for rel, df in db.relations.items():
        attrs = [c for c in df.columns if c not in ("tid", "eid")]
        own = state.cells.where(F.col("rel") == rel)
        many = [a for a in attrs if (rel, a) in state.multi]
        wide = own.groupBy("tid").agg(*((F.collect_set if a in many else F.min)(F.when(F.col("attr") == a, F.col("value"))).alias(a) for a in attrs))
        for a in many:
            wide = wide.withColumn(a, F.explode_outer(a))
        wide = wide.select("tid", *(F.col(a).cast(df.schema[a].dataType).alias(a) for a in attrs))
        base = df.select("tid", F.col("eid").alias("__e")).join(state.reps, F.col("__e") == F.col("node"), "left").select("tid", F.coalesce("rep", "__e").alias("eid"))
        out[rel] = base.join(wide, "tid", "left")
    return replace(db, relations=out, orders=state.orders)


def consequences(db: Database, view: Database, rule: HybridRule, number: int) -> tuple[str, DataFrame]:
    """("cells" | "same" | "diff" | "orders" | "models", new facts that the rule gives on validated data)."""
    told = [F.lit(rule.name).alias("rule"), F.lit(number).alias("round")]
    if shape := fd_shape(rule):  # the values of a group go to its members: no pairs
        rel, xs, b, constants = shape
        df = view.relations[rel]
        for c in constants:
            df = df.where(F.expr(f"{c.attr} {c.op} {sql_literal(c.value)}"))
        values = df.where(F.col(b).isNotNull()).groupBy(*xs, F.col(b).cast("string").alias("value")).agg(F.array(F.min("tid")).alias("premises"))
        met = df.select("tid", *xs).join(values, xs) if xs else df.select("tid").crossJoin(F.broadcast(values))
        return "cells", met.select(F.lit(rel).alias("rel"), "tid", F.lit(b).alias("attr"), "value", *told, "premises")
    now = valuations(view, rule, check=False)
    rels, p = rule.variables(), rule.head
    rows = F.array(*(col(v, "tid") for v in rels)).alias("premises")

    def cell(var, attr, value, of=now):
        return of.where(value.isNotNull()).select(F.lit(rels[var]).alias("rel"), col(var, "tid").alias("tid"), F.lit(attr).alias("attr"), value.cast("string").alias("value"), *told, rows)

    if isinstance(p, Const):
        return "cells", cell(p.var, p.attr, F.lit(str(p.value)))
    if isinstance(p, Cmp):
        if p.op != "=":
            raise TypeError(f"a chase can't act on {p}")
        return "cells", cell(p.left, p.a, col(p.right, p.b)).unionByName(cell(p.right, p.b, col(p.left, p.a)))
    if isinstance(p, PathValue):
        return "cells", cell(p.var, p.attr, F.col("__end"), now.join(walk(view, p.vertex, p.path, "__end"), f"{p.vertex}__vid"))
    if isinstance(p, Predict):
        guess = view.predictions[p.attr].select(F.col("tid").alias(f"{p.var}__tid"), F.col("value").alias("__end"))
        return "cells", cell(p.var, p.attr, F.col("__end"), now.join(guess, f"{p.var}__tid"))
    if isinstance(p, SameEntity | DiffEntity):
        pair = [F.least(col(p.left, "eid"), col(p.right, "eid")).alias("a"), F.greatest(col(p.left, "eid"), col(p.right, "eid")).alias("b")]
        return ("same" if isinstance(p, SameEntity) else "diff"), now.where(col(p.left, "eid") != col(p.right, "eid")).select(*pair).distinct()
    if isinstance(p, Order | Rank):
        return "orders", now.where(col(p.lo, "tid") != col(p.hi, "tid")).select(F.lit(p.attr).alias("attr"), col(p.lo, "tid").alias("lo"), col(p.hi, "tid").alias("hi"), F.lit(p.strict).alias("strict")).distinct()
    if isinstance(p, Model):
        return "models", now.select(F.lit(p.name).alias("model"), col(p.left, "tid").alias("a"), col(p.right, "tid").alias("b")).distinct()
    raise TypeError(p)


def reads(rule: HybridRule) -> set[tuple]:
    """What a rule reads: (relation, attribute), ("eid",) or ("order", attribute)."""
    rels, out = rule.variables(), set()
    for p in rule.body:
        if isinstance(p, Order | Rank):
            out.add(("order", p.attr))
        elif isinstance(p, SameEntity | DiffEntity):
            out.add(("eid",))
        else:
            out |= {("eid",) if a == "eid" else (rels.get(v), a) for v, a in uses(p)}
    p = rule.head
    if isinstance(p, Cmp):  # the value that one side hands to the other
        out |= {(rels[p.left], p.a), (rels[p.right], p.b)}
    if isinstance(p, SameEntity | DiffEntity) or rule.scope == "entity":
        out.add(("eid",))
    return out


def activated(rules: list[HybridRule], touched: set[tuple] | None) -> list[HybridRule]:
    """The rules that read something touched; all of them where nothing is known yet, and rules without premises then only."""
    return rules if touched is None else [r for r in rules if reads(r) & touched]


Reviewer = Callable[[DataFrame], DataFrame]


def resolve_mi(candidates: DataFrame) -> DataFrame:
    """(rel, tid, attr, value): the strongest candidate of each cell, of equals the smallest value; candidates have `strength`."""
    best = F.max_by("value", F.struct("strength", F.lit(0))).alias("v")
    top = candidates.groupBy("rel", "tid", "attr").agg(F.max("strength").alias("strength"))
    del best
    return candidates.join(top, ["rel", "tid", "attr", "strength"]).groupBy("rel", "tid", "attr").agg(F.min("value").alias("value"))


def resolve_td(pairs: DataFrame) -> DataFrame:
    """Of contradictory directions (a pair each way, one strict) the more confident stays, of equals that of smaller lo; pairs have `confidence`."""
    back = pairs.select(F.col("attr"), F.col("hi").alias("lo"), F.col("lo").alias("hi"), F.col("strict").alias("bs"), F.col("confidence").alias("bc"))
    met = pairs.join(back, ["attr", "lo", "hi"], "left")
    lost = F.expr("bc is not null and (strict or bs) and (bc > confidence or (bc = confidence and hi < lo))")
    return met.where(~F.coalesce(lost, F.lit(False))).select("attr", "lo", "hi", "strict", "confidence")


def cell_conflicts(cells: DataFrame) -> DataFrame:
    """(rel, tid, attr, kinds) of cells with more than one value."""
    return cells.groupBy("rel", "tid", "attr").agg(F.count_distinct("value").alias("kinds")).where("kinds > 1")


def _union(dfs: list[DataFrame]) -> DataFrame:
    out = dfs[0]
    for x in dfs[1:]:
        out = out.unionByName(x)
    return out


def _pairs(spark: SparkSession, df: DataFrame | None, ddl: str = "a bigint, b bigint") -> DataFrame:
    return spark.createDataFrame([], ddl) if df is None else df


@dataclass
class Barred:
    """Facts that a dispute left unsettled, and cells that only those in `fixed` may fill."""

    cells: DataFrame  # rel, tid, attr
    orders: DataFrame  # attr, lo, hi
    same: DataFrame  # a, b: entities whose groups were disputed


def one_round(db: Database, state: FixState, rules: list[HybridRule], number: int, closed: DataFrame, barred: Barred) -> tuple[FixState, dict, set]:
    """All consequences of the rules on the state; `closed` are cells that take no further value."""
    view = validated(db, state)
    needed = {rel for r in rules for rel in r.variables().values()}
    view.relations = {k: cut_lineage(v) if k in needed else v for k, v in view.relations.items()}
    found: dict[str, list[DataFrame]] = {}
    for r in rules:
        kind, df = consequences(db, view, r, number)
        found.setdefault(kind, []).append(df)
    spark = state.cells.sparkSession
    new = {"cells": 0, "same": 0, "orders": 0}
    touched: set[tuple] = set()
    cells, same, orders, multi = state.cells, state.same, state.orders, state.multi
    diff, models = _pairs(spark, state.diff), _pairs(spark, state.models, "model string, a bigint, b bigint")
    if "cells" in found:
        got = _union(found["cells"]).groupBy(*KEY, "value").agg(F.min(F.struct("rule", "round", "premises")).alias("w")).select(*KEY, "value", "w.*")
        got = got.join(closed.select(*KEY), KEY, "left_anti").join(barred.cells, KEY, "left_anti").join(cells.select(*KEY, "value"), [*KEY, "value"], "left_anti")
        got = cut_lineage(got.select(*cells.columns))
        # relations and attributes are few: one row for each of them comes to the driver
        counts = got.groupBy("rel", "attr").count().collect()
        new["cells"] = sum(r["count"] for r in counts)
        if new["cells"]:
            cells = cut_lineage(cells.unionByName(got))
            touched |= {(r.rel, r.attr) for r in counts}
            clash = cells.groupBy(*KEY).agg(F.count("*").alias("n")).where("n > 1").select("rel", "attr").distinct().collect()
            multi = frozenset((r.rel, r.attr) for r in clash)
    if "same" in found:
        got = _union(found["same"]).distinct().join(barred.same.select(F.col("node").alias("a")), "a", "left_anti").join(barred.same.select(F.col("node").alias("b")), "b", "left_anti")
        got = cut_lineage(got.select("a", "b"))
        new["same"] = got.count()
        if new["same"]:
            same = cut_lineage(same.unionByName(got).distinct())
            touched.add(("eid",))
    if "diff" in found:
        diff = cut_lineage(diff.unionByName(_union(found["diff"])).distinct())
    if "models" in found:
        models = cut_lineage(models.unionByName(_union(found["models"])).distinct())
    if "orders" in found:
        had = orders.select("attr", "lo", "hi", F.col("strict").alias("had"))
        got = _union(found["orders"]).join(had, ["attr", "lo", "hi"], "left").where("had is null or (strict and not had)").select(*orders.columns)
        got = cut_lineage(got.join(barred.orders, ["attr", "lo", "hi"], "left_anti").distinct())
        attrs = sorted(r.attr for r in got.select("attr").distinct().collect())
        if attrs:
            both = orders.unionByName(got)
            grown = [close_orders(both.where(F.col("attr") == a)).select(F.lit(a).alias("attr"), "lo", "hi", "strict") for a in attrs]
            rest = orders.where(~F.col("attr").isin(attrs))
            after = cut_lineage(_union([rest, *grown]).join(barred.orders, ["attr", "lo", "hi"], "left_anti"))
            new["orders"] = after.join(orders, ["attr", "lo", "hi", "strict"], "left_anti").count()
            touched |= {("order", a) for a in attrs} if new["orders"] else set()
            orders = after
    state = FixState(cells, same, orders, state.rejected, None if new["same"] else state.reps, diff, models, multi)
    return state, {"round": number, "rules": len(rules), **new}, touched


TASK_OF = {"SameEntity": "ER", "DiffEntity": "ER", "Cmp": "CR", "Const": "MI", "PathValue": "MI", "Predict": "MI", "Model": "ER", "Order": "TD", "Rank": "TD"}


def task(rule: HybridRule) -> str:
    """ER, CR, MI or TD by the rule's head; a name that begins with `mi_` marks imputation."""
    return "MI" if rule.name.startswith("mi_") else TASK_OF[type(rule.head).__name__]


def stratum(rule: HybridRule) -> int:
    """0 logic and models that compare, 1 values taken from the graph, 2 predictions: later ones fill only what is empty by then."""
    parts = (*rule.body, rule.head)
    return 2 if any(isinstance(p, Predict | Corr) for p in parts) else 1 if any(isinstance(p, PathValue | PathMatch) for p in parts) else 0


def derive(db: Database, rules: list[HybridRule], truth: FixState, start: FixState, barred: Barred, variant: str, max_rounds: int, touched: set | None = None) -> tuple[FixState, int, list[dict]]:
    """The least fixpoint from `start`; raises if it is not reached in max_rounds rounds."""
    state, number, metrics = start, 0, []

    def run(group, closed, once=False, touched=None):
        nonlocal state, number
        changed = False
        while active := activated(group, touched):
            if number >= max_rounds:
                raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
            number += 1
            state, m, touched = one_round(db, state, active, number, closed, barred)
            metrics.append(m)
            if not touched:
                break
            changed = True
            if once:
                break
        return changed

    given = truth.cells.select(*KEY).distinct()
    levels = sorted({stratum(r) for r in rules})
    for level in levels:
        group = [r for r in rules if stratum(r) <= level]
        # what was empty when this stratum began may be filled by it; the rest is closed to it but open to disputes of its own rules
        closed = given if level == levels[0] else cut_lineage(given.unionByName(state.cells.select(*KEY)).distinct())
        if variant in ("unified", "no_models"):
            run(group, closed, touched=touched if level == levels[0] else None)
        else:
            while True:
                changed = [run([r for r in group if task(r) == t], closed, once=variant == "single_pass") for t in ("ER", "CR", "MI", "TD")]
                if variant == "single_pass" or not any(changed):
                    break
    return state, number, metrics


def settle(db: Database, rules: list[HybridRule], truth: FixState, state: FixState, barred: Barred, reviewer: Reviewer | None) -> tuple[FixState, Barred, DataFrame, int]:
    """The truth with what was settled, what is barred now, the values refused, and how many disputes there were."""
    spark = state.cells.sparkSession
    clash = cell_conflicts(state.cells).select(*KEY)
    disputed = cut_lineage(state.cells.join(clash, KEY, "left_semi"))
    bad = order_conflicts_of(state.orders)
    apart = spark.createDataFrame([], "node bigint")
    if state.diff is not None:
        reps = state.reps if state.reps is not None else entity_closure(state.same, "a", "b")
        ra, rb = reps.selectExpr("node as a", "rep as ra"), reps.selectExpr("node as b", "rep as rb")
        wrong = state.diff.join(ra, "a").join(rb, "b").where("ra = rb").select(F.col("ra").alias("rep")).distinct()
        apart = reps.join(wrong, "rep").select("node")
    n = disputed.select(*KEY).distinct().count(), bad.count(), apart.count()
    fixed, rejected = truth.cells, truth.rejected
    if n[0]:
        modelled = {r.name for r in rules if stratum(r) == 2}
        strengths = [d.select(F.lit(a).alias("attr"), "tid", F.col("value").cast("string").alias("value"), "strength") for a, d in db.strengths.items()]
        chosen = disputed.where("false")
        if modelled and strengths:
            weighed = disputed.join(_union(strengths), ["attr", "tid", "value"], "left").withColumn("strength", F.coalesce("strength", F.lit(0.0)))
            only = disputed.groupBy(*KEY).agg(F.bool_and(F.col("rule").isin(sorted(modelled))).alias("m")).where("m").select(*KEY)
            best = resolve_mi(weighed.join(only, KEY, "left_semi"))
            chosen = disputed.join(best, [*KEY, "value"], "left_semi")
        if reviewer is not None:
            open_ = disputed.join(chosen.select(*KEY), KEY, "left_anti")
            told = reviewer(open_)
            chosen = chosen.unionByName(told.join(cell_conflicts(told).select(*KEY), KEY, "left_anti").select(*chosen.columns))
        chosen = cut_lineage(chosen)
        fixed = cut_lineage(fixed.unionByName(chosen))
        rejected = cut_lineage(rejected.unionByName(disputed.join(chosen.select(*KEY, "value"), [*KEY, "value"], "left_anti").select(*KEY, "value")).distinct())
        unsettled = disputed.select(*KEY).distinct().join(chosen.select(*KEY), KEY, "left_anti")
        barred = replace(barred, cells=cut_lineage(barred.cells.unionByName(unsettled).distinct()))
    if n[1]:
        lost = bad
        if db.ranked is not None and "confidence" in db.ranked.columns:
            sure = db.ranked.groupBy("attr", "lo", "hi").agg(F.max("confidence").alias("confidence"))
            weighed = bad.join(state.orders, ["attr", "lo", "hi"]).join(sure, ["attr", "lo", "hi"], "left").withColumn("confidence", F.coalesce("confidence", F.lit(0.0)))
            level = weighed.alias("x").join(weighed.alias("y"), F.expr("x.attr = y.attr and x.lo = y.hi and x.hi = y.lo and x.confidence > y.confidence")).select("x.attr", "x.lo", "x.hi")
            lost = bad.join(level, ["attr", "lo", "hi"], "left_anti")
        barred = replace(barred, orders=cut_lineage(barred.orders.unionByName(lost).distinct()))
    if n[2]:
        barred = replace(barred, same=cut_lineage(barred.same.unionByName(apart).distinct()))
    return replace(truth, cells=fixed, rejected=rejected), barred, rejected, sum(n)


def order_conflicts_of(orders: DataFrame) -> DataFrame:
    """(attr, lo, hi) of pairs that hold in both directions, one of them strict; each direction is a row."""
    back = orders.select("attr", F.col("lo").alias("hi"), F.col("hi").alias("lo"), F.col("strict").alias("back"))
    return orders.join(back, ["attr", "lo", "hi"]).where("strict or back").select("attr", "lo", "hi").distinct()


def chase(db: Database, rules: list[HybridRule], truth: FixState, variant: str = "unified", max_rounds: int = 60, reviewer: Reviewer | None = None, start: FixState | None = None, touched: set | None = None) -> ChaseResult:
    """Variants: unified; no_models (rules with models left out); staged (task by task, repeated until stable); single_pass (each task once: ER, CR, MI, TD).

    A single pass settles its disputes by dropping them, for it does not derive again.
    """
    if variant == "no_models":
        rules = [r for r in rules if not r.uses_model()]
    spark = truth.cells.sparkSession
    barred = Barred(spark.createDataFrame([], "rel string, tid bigint, attr string"), spark.createDataFrame([], "attr string, lo bigint, hi bigint"), spark.createDataFrame([], "node bigint"))
    given, rounds, metrics, disputes = truth, 0, [], 0
    now = start or truth
    while True:
        state, n, m = derive(db, rules, given, now, barred, variant, max_rounds, touched)
        rounds, metrics = rounds + n, metrics + m
        given, barred, rejected, found = settle(db, rules, given, state, barred, reviewer)
        disputes += found
        if not found:
            break
        if variant == "single_pass":
            cells = state.cells.join(barred.cells, KEY, "left_anti").join(rejected, [*KEY, "value"], "left_anti")
            state = replace(state, cells=cut_lineage(cells), orders=cut_lineage(state.orders.join(barred.orders, ["attr", "lo", "hi"], "left_anti")))
            break
        now, touched = given, None  # all again from the truth: what rested on a dispute goes
    return ChaseResult(replace(state, rejected=given.rejected, multi=frozenset()), rounds, metrics, truth, disputes)


def chase_incremental(db: Database, rules: list[HybridRule], before: ChaseResult, delta: DataFrame | None = None, deleted: DataFrame | None = None, **options) -> ChaseResult:
    """The result for the truth with `delta` (cells) added and `deleted` (rel, tid, attr) taken away, equal to a chase of the whole.

    Additions to a state without disputes go on from it with the rules they touch. A dispute, before or because of them, or a
    deletion has all derived again from the truth, as fixes may lose what they rest on.
    """
    truth = before.truth or before.state
    cells = truth.cells if deleted is None else truth.cells.join(deleted.select(*KEY), KEY, "left_anti")
    if delta is not None:
        cells = cells.unionByName(delta.join(cells.select(*KEY), KEY, "left_anti").select(*cells.columns))
    whole = replace(truth, cells=cut_lineage(cells), reps=None)
    if deleted is not None or before.disputes or delta is None:
        return chase(db, rules, whole, **options)
    s = before.state
    against = delta.join(s.cells.select(*KEY, F.col("value").alias("had")), KEY).where("had <> value")
    if against.limit(1).count():  # what was derived before is refuted by the truth that comes now
        return chase(db, rules, whole, **options)
    fresh = delta.join(s.cells.select(*KEY), KEY, "left_anti").select(*s.cells.columns)
    begun = replace(s, cells=cut_lineage(s.cells.unionByName(fresh)))
    touched = {(r.rel, r.attr) for r in delta.select("rel", "attr").distinct().collect()}
    out = chase(db, rules, whole, start=begun, touched=touched, **options)
    return out


def apply_fixes(db: Database, state: FixState) -> dict[str, DataFrame]:
    """The relations with validated cells in place of the stored ones and eids replaced by their group's representative."""
    view = validated(db, state)
    out = {}
    for rel, df in db.relations.items():
        attrs = [c for c in df.columns if c not in ("tid", "eid")]
        fixed = view.relations[rel].select("tid", F.col("eid").alias("__eid"), *(F.col(a).alias(f"__{a}") for a in attrs))
        out[rel] = df.join(fixed, "tid", "left").select("tid", F.coalesce("__eid", "eid").alias("eid"), *(F.coalesce(f"__{a}", a).alias(a) for a in attrs))
    return out
