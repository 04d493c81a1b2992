"""From rules to plans: valuations, violations, support and confidence, and SQL text.

Joins are declared on the equalities of the body, in an order that starts from the most selective atom, so that
Catalyst picks the physical join. Rules of dependency shape are rewritten to group counts, which never make pairs.
Comparison with null is not satisfied; a valuation of a row with itself does not count.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .ast import Cmp, Const, Corr, DiffEntity, Her, HybridRule, IsNull, Model, Order, PathMatch, PathValue, Predict, Rank, Rel, SameEntity, Vertex, check_rule

#: Models as one SQL expression for each engine; {a} and {b} stand for the two values. block: an equality key, or None.
MODEL_SQL: dict[str, dict[str, str]] = {}


def register_model(name: str, spark: str, duck: str | None = None, block: str | None = None) -> None:
    MODEL_SQL[name] = {"spark": spark, "duck": duck or spark, "block": block}


register_model("edit", "(1 - levenshtein({a}, {b}) / cast(greatest(length({a}), length({b}), 1) as double))")
register_model("edit_distance", "cast(levenshtein({a}, {b}) as double)")
register_model(
    "same_code",
    "(regexp_extract({a}, 'Discount (Code|ID) ([0-9]+)', 2) = regexp_extract({b}, 'Discount (Code|ID) ([0-9]+)', 2))",
    block="regexp_extract({x}, 'Discount (Code|ID) ([0-9]+)', 2)",
)
register_model(
    "token_jaccard",
    "(size(array_intersect(split(lower({a}), ' '), split(lower({b}), ' '))) / cast(size(array_union(split(lower({a}), ' '), split(lower({b}), ' '))) as double))",
    "(len(list_intersect(string_split(lower({a}), ' '), string_split(lower({b}), ' '))) / cast(len(list_distinct(list_concat(string_split(lower({a}), ' '), string_split(lower({b}), ' ')))) as double))",
)
register_model("same_soundex", "(soundex({a}) = soundex({b}))", block="soundex({x})")


@dataclass
class Database:
    """Relations by name (each with tid, and eid where entities matter) and the tables that predicates read."""

    relations: dict[str, DataFrame]
    orders: DataFrame | None = None  # attr, lo, hi, strict
    ranked: DataFrame | None = None  # attr, lo, hi, strict
    matches: DataFrame | None = None  # tid, vid
    edges: DataFrame | None = None  # src, elabel, dst
    vertices: DataFrame | None = None  # vid, vlabel
    strengths: dict[str, DataFrame] = field(default_factory=dict)  # attr -> (tid, value, strength)
    predictions: dict[str, DataFrame] = field(default_factory=dict)  # attr -> (tid, value)
    by_var: dict[str, DataFrame] = field(default_factory=dict)  # rows that one variable of a rule reads instead of its relation

    def schemas(self) -> dict[str, dict[str, str]]:
        return {n: dict(d.dtypes) for n, d in self.relations.items()}


def col(var: str, attr: str) -> Column:
    return F.col(f"{var}__{attr}")


def condition(p) -> Column:
    """The predicate as an expression over the columns of its variables."""
    if isinstance(p, Const):
        return F.expr(f"{p.var}__{p.attr} {p.op} {sql_literal(p.value)}")
    if isinstance(p, Cmp):
        return F.expr(f"{p.left}__{p.a} {p.op} {p.right}__{p.b}")
    if isinstance(p, IsNull):
        return col(p.var, p.attr).isNull()
    if isinstance(p, Model):
        a, b = f"{p.left}__{p.a}", f"{p.right}__{p.b}"
        if p.name == "edit" and p.op == ">=" and p.threshold is not None and 0 < p.threshold <= 1:
            return F.expr(within_edits(a, b, p.threshold))
        text = MODEL_SQL[p.name]["spark"].format(a=a, b=b)
        return F.expr(text if p.threshold is None else f"{text} {p.op} {p.threshold}D")
    if isinstance(p, SameEntity):
        return col(p.left, "eid") == col(p.right, "eid")
    if isinstance(p, DiffEntity):
        return col(p.left, "eid") != col(p.right, "eid")
    raise TypeError(p)


def within_edits(a: str, b: str, threshold: float) -> str:
    """SQL: `edit` of the threshold or more, with the distance computed in a band as wide as the edits that may be.

    Those are the most for which the model's own expression reaches the threshold, whatever rounding does.
    """
    longest = f"cast(greatest(length({a}), length({b}), 1) as double)"
    guess = f"cast(floor((1 - {threshold}D) * {longest}) as int)"
    reached = lambda k: f"1 - ({k}) / {longest} >= {threshold}D"
    most = f"case when {reached(f'{guess} + 1')} then {guess} + 1 when {reached(guess)} then {guess} else {guess} - 1 end"
    return f"({a} = {b} or levenshtein({a}, {b}, {most}) >= 0)"


def sql_literal(v) -> str:
    return "'" + v.replace("'", "''") + "'" if isinstance(v, str) else str(v)


def variables_of(p) -> set[str]:
    if isinstance(p, Const | IsNull):
        return {p.var}
    if isinstance(p, Cmp | Model | SameEntity | DiffEntity):
        return {p.left, p.right}
    if isinstance(p, Order | Rank):
        return {p.lo, p.hi}
    if isinstance(p, Her | PathMatch | PathValue):
        return {p.var, p.vertex}
    return {p.var}


COSTS = [(Const, 0), (IsNull, 0), (Cmp, 1), (SameEntity, 1), (DiffEntity, 4), (Order, 2), (Rank, 3), (Her, 2), (PathMatch, 3), (PathValue, 3), (Corr, 5), (Predict, 5), (Model, 6)]


def order_predicates(body) -> list:
    """Cheap and selective first: constants, equalities, pair tables, other comparisons, models last."""

    def cost(p):
        base = next(c for k, c in COSTS if isinstance(p, k))
        return base + 3 if isinstance(p, Cmp) and p.op != "=" else base

    return sorted(body, key=cost)


def side(db: Database, rule: HybridRule, var: str) -> DataFrame:
    """Rows of one variable with the filters that concern it alone, columns prefixed."""
    df = db.by_var.get(var, db.relations[rule.variables()[var]])
    df = df.select(*(F.col(c).alias(f"{var}__{c}") for c in df.columns))
    own = [condition(p) for p in order_predicates(rule.body) if isinstance(p, Const | IsNull) and p.var == var]
    return df.where(reduce(Column.__and__, own)) if own else df


def equality(p) -> tuple[str, Column, str, Column] | None:
    """An equi-join the predicate gives: variables and expressions on both sides."""
    if isinstance(p, Cmp) and p.op == "=" and p.left != p.right:
        return p.left, col(p.left, p.a), p.right, col(p.right, p.b)
    if isinstance(p, SameEntity):
        return p.left, col(p.left, "eid"), p.right, col(p.right, "eid")
    if isinstance(p, Model) and MODEL_SQL[p.name]["block"]:
        key = MODEL_SQL[p.name]["block"]
        return p.left, F.expr(key.format(x=f"{p.left}__{p.a}")), p.right, F.expr(key.format(x=f"{p.right}__{p.b}"))
    return None


def pair_table(db: Database, p) -> DataFrame:
    source = db.orders if isinstance(p, Order) else db.ranked
    rows = source.where(F.col("attr") == p.attr)
    rows = rows.where("strict") if p.strict else rows
    return rows.select(F.col("lo").alias(f"{p.lo}__tid"), F.col("hi").alias(f"{p.hi}__tid")).distinct()


def walk(db: Database, vertex: str, path, end: str) -> DataFrame:
    """(vertex__vid, end): labels at the ends of the walks along the path."""
    now = None
    for label in path:
        step = db.edges.where(F.col("elabel") == label).select(F.col("src").alias("__s"), F.col("dst").alias("__d"))
        now = step.select(F.col("__s").alias(f"{vertex}__vid"), F.col("__d").alias("__at")) if now is None else now.join(step, F.col("__at") == F.col("__s")).select(f"{vertex}__vid", F.col("__d").alias("__at"))
    return now.join(db.vertices.select(F.col("vid").alias("__at"), F.col("vlabel").alias(end)), "__at").select(f"{vertex}__vid", end).distinct()


def met_once(now: DataFrame, other: DataFrame, on: list, model) -> DataFrame | None:
    """The join of two sides on equalities and a model, the model evaluated once for each pair of values under equal keys.

    Two more joins pay where values repeat; None where they do not. `on` holds (side, key, other side, key) of each equality.
    """
    sides = {model.left: col(model.left, model.a), model.right: col(model.right, model.b)}
    first = next(v for v in sides if f"{v}__{(model.a if v == model.left else model.b)}" in now.columns)
    second = model.right if first == model.left else model.left
    keys = [(e[1], e[3]) if e[0] == first else (e[3], e[1]) for e in on]
    kinds = []
    for df, var, at in ((now, first, 0), (other, second, 1)):
        value = sides[var]
        known = df.select(*(k[at].alias(f"__{var}_{i}") for i, k in enumerate(keys)), value.alias(f"{var}__{model.a if var == model.left else model.b}")).dropna()
        kinds.append(known.distinct())
        rows, values = known.count(), kinds[-1].count()
        if 2 * values > rows:
            return None
    pairs = kinds[0].join(kinds[1], reduce(Column.__and__, (F.col(f"__{first}_{i}") == F.col(f"__{second}_{i}") for i in range(len(keys))))).where(condition(model))
    names = {v: f"{v}__{model.a if v == model.left else model.b}" for v in sides}
    pairs = pairs.select(*(F.col(f"__{first}_{i}").alias(f"__k{i}") for i in range(len(keys))), *(F.col(names[v]).alias(f"__v_{v}") for v in (first, second)))
    left = now.join(pairs, reduce(Column.__and__, [*(k[0] == F.col(f"__k{i}") for i, k in enumerate(keys)), sides[first] == F.col(f"__v_{first}")]))
    met = left.join(other, reduce(Column.__and__, [*(F.col(f"__k{i}") == k[1] for i, k in enumerate(keys)), F.col(f"__v_{second}") == sides[second]]))
    return met.drop(*(f"__k{i}" for i in range(len(keys))), *(f"__v_{v}" for v in (first, second)))


def valuations(db: Database, rule: HybridRule, check: bool = True) -> DataFrame:
    """All valuations that satisfy the body, one column for each attribute of each variable."""
    if check:
        check_rule(rule, db.schemas())
    rels = rule.variables()
    left = list(rels)
    pending = [p for p in order_predicates(rule.body) if not isinstance(p, Const | IsNull)]
    if rule.scope == "entity" and isinstance(rule.head, Order | Rank):
        pending.insert(0, SameEntity(rule.head.lo, rule.head.hi))
    bound = {left[0]}
    now = side(db, rule, left[0])

    def settle(df):
        for p in list(pending):
            if not isinstance(p, Cmp | Model | SameEntity | DiffEntity) or not variables_of(p) <= bound:
                continue
            df = df.where(condition(p))
            pending.remove(p)
        for p in list(pending):
            if isinstance(p, Order | Rank) and {p.lo, p.hi} <= bound:
                df = df.join(pair_table(db, p), [f"{p.lo}__tid", f"{p.hi}__tid"], "left_semi")
                pending.remove(p)
            elif isinstance(p, Her) and p.var in bound:
                df = df.join(db.matches.select(F.col("tid").alias(f"{p.var}__tid"), F.col("vid").alias(f"{p.vertex}__vid")), f"{p.var}__tid")
                bound.add(p.vertex)
                pending.remove(p)
        for p in list(pending):
            if isinstance(p, PathMatch | PathValue) and {p.var, p.vertex} <= bound:
                name = f"{p.var}__val_{p.attr}"
                ends = walk(db, p.vertex, p.path, name)
                if isinstance(p, PathValue):
                    ends = ends.withColumnsRenamed({name: f"{p.var}__{p.attr}"})
                    df = df.join(ends, [f"{p.vertex}__vid", f"{p.var}__{p.attr}"], "left_semi")
                else:
                    df = df.join(ends, f"{p.vertex}__vid", "left_semi")
                pending.remove(p)
            elif isinstance(p, Corr) and p.var in bound:
                s = db.strengths[p.attr].select(F.col("tid").alias(f"{p.var}__tid"), F.col("value").alias("__v"), F.col("strength").alias("__s")).where(F.col("__s") >= p.threshold)
                if p.value is None:
                    df = df.join(s, (F.col("__v") == col(p.var, p.attr)) & (df[f"{p.var}__tid"] == s[f"{p.var}__tid"]), "left_semi")
                else:
                    df = df.join(s.where(F.col("__v") == F.lit(p.value)).select(f"{p.var}__tid"), f"{p.var}__tid", "left_semi")
                pending.remove(p)
        return df

    now = settle(now)
    while len(bound & set(rels)) < len(rels):
        rest = [v for v in rels if v not in bound]
        linked = {v: [p for p in pending if (e := equality(p)) and v in (e[0], e[2]) and ({e[0], e[2]} - {v}) <= bound] for v in rest}
        paired = {v: [p for p in pending if isinstance(p, Order | Rank) and v in (p.lo, p.hi) and ({p.lo, p.hi} - {v}) <= bound] for v in rest}
        v = max(rest, key=lambda v: (len(linked[v]), len(paired[v])))
        other = side(db, rule, v)
        if linked[v]:
            on = [e[1] == e[3] for p in linked[v] if (e := equality(p))]
            same = [col(v, "tid") != col(b, "tid") for b in bound if rels.get(b) == rels[v] and "tid" in db.relations[rels[v]].columns]
            models = [p for p in pending if isinstance(p, Model) and p.threshold is not None and v in (p.left, p.right) and p.left != p.right and {p.left, p.right} - {v} <= bound]
            once = met_once(now, other, [equality(p) for p in linked[v]], models[0]) if models and len(bound & set(rels)) == 1 else None
            if once is None:
                now = now.join(other, reduce(Column.__and__, [*on, *same]))
            else:
                pending.remove(models[0])
                now = once.where(reduce(Column.__and__, same)) if same else once
        elif paired[v]:
            now = now.join(pair_table(db, paired[v][0]), f"{(({paired[v][0].lo, paired[v][0].hi}) - {v}).pop()}__tid").join(other, f"{v}__tid")
            pending.remove(paired[v][0])
        else:
            same = [col(v, "tid") != col(b, "tid") for b in bound if rels.get(b) == rels[v] and "tid" in db.relations[rels[v]].columns]
            now = now.join(other, reduce(Column.__and__, same)) if same else now.crossJoin(other)
        bound.add(v)
        now = settle(now)
    if pending:
        raise TypeError(f"no access path for {pending}")
    return now


def head_found(db: Database, rule: HybridRule, now: DataFrame) -> DataFrame:
    """The valuations with `__true`, `__found` and `__expected` of the head."""
    p = rule.head
    if isinstance(p, Const):
        return now.withColumns({"__true": condition(p), "__found": col(p.var, p.attr).cast("string"), "__expected": F.lit(str(p.value))})
    if isinstance(p, Cmp):
        return now.withColumns({"__true": condition(p), "__found": col(p.left, p.a).cast("string"), "__expected": col(p.right, p.b).cast("string")})
    if isinstance(p, SameEntity | DiffEntity):
        return now.withColumns({"__true": condition(p), "__found": col(p.left, "eid").cast("string"), "__expected": col(p.right, "eid").cast("string")})
    if isinstance(p, Model):
        return now.withColumns({"__true": condition(p), "__found": col(p.left, p.a).cast("string"), "__expected": col(p.right, p.b).cast("string")})
    if isinstance(p, Order | Rank):
        known = pair_table(db, p).withColumn("__known", F.lit(True))
        return now.join(known, [f"{p.lo}__tid", f"{p.hi}__tid"], "left").withColumns({"__true": F.coalesce("__known", F.lit(False)), "__found": F.lit(None).cast("string"), "__expected": F.lit(p.attr)}).drop("__known")
    if isinstance(p, PathValue):
        name = "__end"
        return now.join(walk(db, p.vertex, p.path, name), f"{p.vertex}__vid").withColumns({"__true": col(p.var, p.attr) == F.col(name), "__found": col(p.var, p.attr).cast("string"), "__expected": F.col(name)}).drop(name)
    if isinstance(p, Predict):
        told = db.predictions[p.attr].select(F.col("tid").alias(f"{p.var}__tid"), F.col("value").alias("__end"))
        return now.join(told, f"{p.var}__tid").withColumns({"__true": col(p.var, p.attr) == F.col("__end"), "__found": col(p.var, p.attr).cast("string"), "__expected": F.col("__end").cast("string")}).drop("__end")
    raise TypeError(p)


def symmetric(rule: HybridRule) -> bool:
    """Two variables of one relation that may change places without changing the rule."""
    rels = rule.variables()
    if len(rels) != 2 or len(set(rels.values())) != 1:
        return False
    t, s = rels
    swap = {t: s, s: t}

    def turned(p):
        if isinstance(p, Const):
            return Const(swap[p.var], p.attr, p.op, p.value)
        if isinstance(p, Cmp) and p.op in ("=", "<>") and p.a == p.b or isinstance(p, Model) and p.a == p.b or isinstance(p, SameEntity | DiffEntity):
            return p
        return None

    return all((q := turned(p)) is p or q in rule.body for p in rule.body) and turned(rule.head) is rule.head


def mixed_groups(db: Database, rule: HybridRule) -> Database:
    """For a rule with a model: rows of groups of equal keys whose head values are all one cannot break it, and are left out."""
    rels, p = rule.variables(), rule.head
    if not isinstance(p, Cmp) or p.op != "=" or p.a != p.b or len(rels) != 2 or len(set(rels.values())) != 1 or db.by_var or not any(isinstance(x, Model) for x in rule.body):
        return db
    keys = [x.a for x in rule.body if isinstance(x, Cmp) and x.op == "=" and x.left != x.right and x.a == x.b]
    if not keys or p.left == p.right:
        return db
    df = db.relations[rels[p.left]]
    kinds = df.dropna(subset=keys).groupBy(*keys).agg(F.min(p.a).alias("__a"), F.max(p.a).alias("__b"), F.count_if(F.col(p.a).isNull()).alias("__n"))
    rows = df.join(kinds.where("__a <> __b or __n > 0").select(*keys), keys, "left_semi").select(*df.columns)
    return replace(db, by_var={v: rows for v in rels})


def detect(db: Database, rule: HybridRule) -> DataFrame:
    """Violations: rule, kind, tids, attr, found, expected. Of a symmetric rule only the valuation with tids in order.

    kind: `conflict` if both sides of the head are known, `missing` if one is null; ER and order heads have kinds of their own.
    """
    now = head_found(db, rule, valuations(mixed_groups(db, rule), rule)).where("__true is not true")
    rels = list(rule.variables())
    if symmetric(rule):
        now = now.where(col(rels[0], "tid") < col(rels[1], "tid"))
    kind = F.when(F.col("__found").isNull() | F.col("__expected").isNull(), "missing").otherwise("conflict")
    if isinstance(rule.head, SameEntity | DiffEntity):
        kind = F.lit("duplicate")
    elif isinstance(rule.head, Order | Rank):
        kind = F.lit("stale")
    attr = getattr(rule.head, "attr", getattr(rule.head, "a", "eid"))
    return now.select(F.lit(rule.name).alias("rule"), kind.alias("kind"), F.array(*(col(v, "tid") for v in rels)).alias("tids"), F.lit(attr).alias("attr"), F.col("__found").alias("found"), F.col("__expected").alias("expected"))


def fd_shape(rule: HybridRule) -> tuple[str, list[str], str, list] | None:
    """(relation, X, B, constants) if the rule says that rows equal on X (and on constants) are equal on B."""
    if not symmetric(rule) or not isinstance(rule.head, Cmp) or rule.head.op != "=":
        return None
    rels = rule.variables()
    first = next(iter(rels))
    if not all(isinstance(p, Const) or isinstance(p, Cmp) and p.op == "=" for p in rule.body):
        return None
    return rels[first], [p.a for p in rule.body if isinstance(p, Cmp)], rule.head.a, [p for p in rule.body if isinstance(p, Const) and p.var == first]


#: Ordered pairs of n rows, in a type that holds those of any group.
PAIRS_OF = "cast(cast(n as decimal(19,0)) * (n - 1) as decimal(38,0))"


def group_counts(db: Database, rule: HybridRule) -> DataFrame:
    """For a rule of dependency shape: X columns, n rows with a value, and the pairs that agree on it; two-level counts, no pairs."""
    rel, xs, b, constants = fd_shape(rule)
    df = db.relations[rel].where(F.col(b).isNotNull())
    for x in xs:
        df = df.where(F.col(x).isNotNull())
    for p in constants:
        df = df.where(F.expr(f"{p.attr} {p.op} {sql_literal(p.value)}"))
    per = df.groupBy(*xs, b).agg(F.count("*").alias("n"))
    return per.groupBy(*xs).agg(F.sum("n").alias("n"), F.sum(F.expr(PAIRS_OF)).alias("agree"), F.count("*").alias("kinds"))


def rule_stats(db: Database, rule: HybridRule) -> DataFrame:
    """(rule, premise, satisfied): ordered valuations of the body (null heads left out) and those with a true head."""
    if fd_shape(rule):
        g = group_counts(db, rule)
        return g.agg(F.coalesce(F.sum(F.expr(PAIRS_OF)), F.lit(0)).cast("bigint").alias("premise"), F.coalesce(F.sum("agree"), F.lit(0)).cast("bigint").alias("satisfied")).select(F.lit(rule.name).alias("rule"), "premise", "satisfied")
    now = head_found(db, rule, valuations(db, rule)).where("__true is not null")
    return now.agg(F.count("*").alias("premise"), F.count_if("__true").alias("satisfied")).select(F.lit(rule.name).alias("rule"), "premise", "satisfied")


def confidence(db: Database, rule: HybridRule) -> tuple[float, float]:
    """(support, confidence): satisfied valuations over all valuations, and over those of the body."""
    r = rule_stats(db, rule).first()
    total = 1.0
    for rel in rule.variables().values():
        total *= max(1, db.relations[rel].count())
    return r.satisfied / total, r.satisfied / r.premise if r.premise else 0.0


def satisfies(db: Database, rules) -> bool:
    """No violation of any rule; stops at the first one found."""
    return not any(detect(db, r).limit(1).count() for r in rules)


def violating_groups(db: Database, rule: HybridRule) -> DataFrame:
    """X columns, rows and distinct values of groups that break a rule of dependency shape; linear in the rows."""
    return group_counts(db, rule).where("kinds > 1").drop("agree")


def error_cells(violations: DataFrame, truth: DataFrame | None = None) -> DataFrame:
    """(tid, attr) of cells that violations put in doubt; cells in `truth` (tid, attr) are cleared."""
    cells = violations.select(F.explode("tids").alias("tid"), "attr").distinct()
    return cells if truth is None else cells.join(truth.select("tid", "attr"), ["tid", "attr"], "left_anti")


def minority_cells(df: DataFrame, xs: list[str], b: str) -> DataFrame:
    """(tid, attr) of cells that differ from the most frequent value of their group (of all, if several are)."""
    per = df.where(F.col(b).isNotNull()).groupBy(*xs, b).agg(F.count("*").alias("n"))
    top = per.groupBy(*xs).agg(F.max("n").alias("most"), F.count("*").alias("kinds"))
    odd = per.join(top, xs).where("kinds > 1")
    tied = odd.where("n = most").groupBy(*xs).agg(F.count("*").alias("tops"))
    odd = odd.join(tied, xs).where("n < most or tops > 1").select(*xs, b)
    return df.join(odd, [*xs, b], "left_semi").select("tid", F.lit(b).alias("attr"))


# ------------------------------------------------------------------------------------------ SQL text


def sql_condition(p, engine: str, tables: dict[str, str]) -> str:
    if isinstance(p, Const):
        return f"{p.var}.{p.attr} {p.op} {sql_literal(p.value)}"
    if isinstance(p, Cmp):
        return f"{p.left}.{p.a} {p.op} {p.right}.{p.b}"
    if isinstance(p, IsNull):
        return f"{p.var}.{p.attr} is null"
    if isinstance(p, Model):
        text = MODEL_SQL[p.name][engine].format(a=f"{p.left}.{p.a}", b=f"{p.right}.{p.b}")
        return text if p.threshold is None else f"{text} {p.op} {p.threshold}"
    if isinstance(p, SameEntity):
        return f"{p.left}.eid = {p.right}.eid"
    if isinstance(p, DiffEntity):
        return f"{p.left}.eid <> {p.right}.eid"
    if isinstance(p, Order | Rank):
        strict = " and o.strict" if p.strict else ""
        name = tables["orders" if isinstance(p, Order) else "ranked"]
        return f"exists (select 1 from {name} o where o.attr = '{p.attr}' and o.lo = {p.lo}.tid and o.hi = {p.hi}.tid{strict})"
    raise TypeError(f"{p} has no SQL form here")


def to_sql(rule: HybridRule, engine: str = "spark", tables: dict[str, str] | None = None, select: str | None = None) -> str:
    """The rule's violations as plain SQL: joins and predicates as written, no rewrite, no blocking (the SQL baseline)."""
    tables = {"orders": "order_pair", "ranked": "ranked_pair"} | (tables or {})
    rels = rule.variables()
    body = [sql_condition(p, engine, tables) for p in rule.body]
    if rule.scope == "entity" and isinstance(rule.head, Order | Rank):
        body.append(f"{rule.head.lo}.eid = {rule.head.hi}.eid")
    names = list(rels)
    body += [f"{a}.tid <> {b}.tid" for i, a in enumerate(names) for b in names[i + 1 :] if rels[a] == rels[b]]
    if symmetric(rule):
        body.append(f"{names[0]}.tid < {names[1]}.tid")
    what = select or ", ".join(f"{v}.tid as {v}_tid" for v in names)
    return f"select {what} from {', '.join(f'{tables.get(r, r)} {v}' for v, r in rels.items())} where {' and '.join([*body, f'not coalesce({sql_condition(rule.head, engine, tables)}, false)'])}"


# ------------------------------------------------------------------------------------------ corrections by groups


def majority_values(df: DataFrame, xs: list[str], b: str) -> DataFrame:
    """(X, __top) the most frequent value of each group that has one; groups with a tie have none. Counts only, no pairs."""
    known = df.where(F.col(b).isNotNull())
    for x in xs:
        known = known.where(F.col(x).isNotNull())
    per = known.groupBy(*xs, b).agg(F.count("*").alias("n"))
    best = per.groupBy(*xs).agg(F.max(F.struct("n", b)).alias("m"), F.max("n").alias("most"))
    tied = per.join(best.select(*xs, "most"), xs).where("n = most").groupBy(*xs).agg(F.count("*").alias("tops")).where("tops = 1")
    return best.join(tied, xs).select(*xs, F.col(f"m.{b}").alias("__top"))


def majority_fixes(df: DataFrame, xs: list[str], b: str) -> DataFrame:
    """(tid, value) of cells that are null or differ from the only most frequent value of their group."""
    met = df.join(majority_values(df, xs, b), xs)
    return met.where(~F.col(b).eqNullSafe(F.col("__top"))).select("tid", F.col("__top").cast("string").alias("value"))


# ------------------------------------------------------------------------------------------ updates


def _touching(db: Database, changed: dict[str, DataFrame], rule: HybridRule) -> DataFrame:
    """Violations with a changed row at one variable at least: the first such variable reads the changed rows, those before it the others."""
    rels = list(rule.variables().items())
    out = None
    for i, (var, rel) in enumerate(rels):
        if rel not in changed:
            continue
        by_var = {v: db.relations[r].join(changed[r].select("tid"), "tid", "left_anti") for v, r in rels[:i] if r in changed}
        by_var[var] = changed[rel]
        found = detect(replace(db, by_var=by_var), rule)
        out = found if out is None else out.unionByName(found)
    if out is None:
        raise ValueError("no relation of the rule has changed")
    return out


def apply_update(df: DataFrame, inserted: DataFrame | None, deleted: DataFrame | None) -> DataFrame:
    """The relation after an update; an inserted row replaces one of the same tid."""
    gone = None
    for x in (inserted, deleted):
        if x is not None:
            gone = x.select("tid") if gone is None else gone.unionByName(x.select("tid"))
    out = df if gone is None else df.join(gone.distinct(), "tid", "left_anti")
    return out if inserted is None else out.unionByName(inserted.select(*df.columns))


def detect_incremental(db: Database, rule: HybridRule, inserted: dict[str, DataFrame] | None = None, deleted: dict[str, DataFrame] | None = None) -> DataFrame:
    """(sign, rule, kind, tids, attr, found, expected): violations that an update brings (+) and takes away (-), of any rule.

    Rows inserted with the tid of an old row replace it, so an update is both. Only joins with changed rows are made.
    """
    inserted, deleted = inserted or {}, deleted or {}
    rels = set(rule.variables().values())
    after, came, went = dict(db.relations), {}, {}
    for rel in rels & {*inserted, *deleted}:
        i, d = inserted.get(rel), deleted.get(rel)
        after[rel] = apply_update(db.relations[rel], i, d)
        gone = [x.select("tid") for x in (i, d) if x is not None]
        went[rel] = db.relations[rel].join(reduce(DataFrame.unionByName, gone).distinct(), "tid", "left_semi")
        if i is not None:
            came[rel] = i.select(*db.relations[rel].columns)
    parts = []
    if came:
        parts.append(_touching(replace(db, relations=after), came, rule).withColumn("sign", F.lit("+")))
    if went:
        parts.append(_touching(db, went, rule).withColumn("sign", F.lit("-")))
    return reduce(DataFrame.unionByName, parts)
