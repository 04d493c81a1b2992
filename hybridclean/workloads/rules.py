"""Rule predicates, the sample rules and detection as named queries; oracles count pairs by plain self-joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..catalog import query
from ..fixtures import TEXTS, fixture, with_fixtures
from ..rules.ast import HybridRule, from_cfd, from_dc, from_fd, from_md, parse_rule, Cmp, Rel
from ..session import stored
from ..rules.engine import Database, detect, error_cells, minority_cells, rule_stats, to_sql, violating_groups

TEXTS["part_t"] = "select p_partkey as tid, p_partkey as eid, p_name as name, p_brand as brand, p_type as cat, p_size as size, 2000 + p_size % 24 as year from {part}"
TEXTS["order_t"] = "select o_orderkey as tid, o_custkey as eid, o_orderstatus as status, o_orderdate as odate from {orders}"
TEXTS["nation_t"] = "select cast(n_nationkey as bigint) as tid, n_nationkey as key, n_name as name, n_regionkey as region from {nation}"
TEXTS["document_t"] = "select doc_id as tid, doc_id as eid, text, lang, source, n_chars from {documents}"
TEXTS["order_pair"] = "select 'status' as attr, lo, hi, strict from {stamped} union all select 'home', lo, hi, strict from {stamped}"
TEXTS["her_key"] = "select tid, 10000000 + eid as vid from {store_v}"


def database(spark: SparkSession, sf_dir: str, *names: str) -> Database:
    db = Database({n: fixture(spark, sf_dir, n) for n in names})
    db.orders = fixture(spark, sf_dir, "order_pair")
    db.matches = fixture(spark, sf_dir, "her_key")
    db.edges, db.vertices = fixture(spark, sf_dir, "kg_edge"), fixture(spark, sf_dir, "kg_vertex")
    return db


def violations(rule: HybridRule):
    """Query: tids of the rule's violations, one column for each variable."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        db = database(spark, sf_dir, *set(rule.variables().values()))
        names = list(rule.variables())
        return detect(db, rule).select(*(F.col("tids")[i].alias(f"{v}_tid") for i, v in enumerate(names)))

    return run


def register_rule(key: str, rule: HybridRule | str, sql: str | None = None) -> HybridRule:
    rule = parse_rule(rule) if isinstance(rule, str) else rule
    rels = list(dict.fromkeys(rule.variables().values()))
    text = to_sql(rule, "duck") if sql is None else sql
    query(key, with_fixtures(text, *rels, "order_pair", "kg_edge", "kg_vertex", "her_key"))(violations(rule))
    return rule


# predicates ---------------------------------------------------------------------------------------------
register_rule("rule_const", "r: person_v(t) & t.region = 'ASIA' & t.phone_cc > 20 -> t.status = 'active'")
register_rule("rule_cmp_eq", "r: trans_v(t) & store_v(s) & t.sid = s.eid & s.kind = 'direct' & t.tax_pct > 7 -> t.mfg = 'Brand#11'")
register_rule("rule_cmp_ne", "r: person_v(t) & person_v(s) & t.eid = s.eid & t.region <> s.region -> t.nation = s.nation")
register_rule("rule_cmp_lt", "r: store_v(t) & store_v(s) & t.eid = s.eid & t.accu < s.accu -> t.location = s.location")
register_rule("rule_theta", "r: nation_t(t) & nation_t(s) & t.region = s.region & t.key < s.key -> t.name < s.name")
register_rule("rule_model_edit", "r: person_v(t) & person_v(s) & t.eid = s.eid & edit(t.name, s.name) >= 0.8 -> t.home = s.home")
register_rule("rule_model_jaccard", "r: part_t(t) & part_t(s) & t.brand = s.brand & t.size = s.size & token_jaccard(t.name, s.name) >= 0.3 -> t.cat = s.cat")
register_rule("rule_weak", "r: person_v(t) & person_v(s) & upto[status](t, s) -> t.status = s.status")
register_rule("rule_strict", "r: person_v(t) & person_v(s) & before[status](t, s) -> t.accu_c < s.accu_c")
register_rule("rule_isnull", "r: person_v(t) & null(t.region) -> t.status = 'active'")
register_rule("rule_same_entity", "r: person_v(t) & person_v(s) & t.name = s.name & t.home = s.home -> same(t, s)")
register_rule("rule_fd_nation_region", from_fd("fd_nation_region", "person_v", ["nation"], "region"))
register_rule("rule_cfd_code", from_cfd("cfd_code", "store_v", {"location": "NATION_3"}, "area_code", 13))
register_rule("rule_md_documents", from_md("md_documents", "document_t", "edit", "text", 0.9, ["lang", "n_chars"]))
register_rule("rule_override_model", "r: part_t(t) & part_t(s) & t.brand = s.brand & t.size = s.size & token_jaccard(t.name, s.name) < 0.2 & t.tid < s.tid -> t.year = s.year")
register_rule("rule_explain_model", "r: person_v(t) & person_v(s) & t.eid = s.eid & t.status = s.status -> edit(t.home, s.home) >= 0.8")
SHIP = from_dc("ship_before_order", [Rel("trans_v", "t")], [Cmp("t", "ship", "<", "t", "odate")])
register_rule("rule_dc_ship_order", SHIP)


@query("rule_vertex", with_fixtures("select vid, vlabel from kg_vertex where vkind = 'nation'", "kg_vertex"))
def _(spark, d):
    return fixture(spark, d, "kg_vertex").where("vkind = 'nation'").select("vid", "vlabel")


CODES = """select t.tid as t_tid, s.tid as s_tid from (select tid, pid, sid, ship, regexp_extract(com, '[0-9]+\\)$') as code from trans_dup) t
 join (select tid, pid, sid, ship, regexp_extract(com, '[0-9]+\\)$') as code from trans_dup) s on t.sid = s.sid and t.ship = s.ship and t.code = s.code where t.tid < s.tid and t.pid <> s.pid"""
# sample rules -------------------------------------------------------------------------------------------
PHI = {
    "phi_01": register_rule("phi_01", "phi_01: trans_dup(t) & trans_dup(s) & t.sid = s.sid & t.ship = s.ship & same_code(t.com, s.com) -> t.pid = s.pid", CODES),
    "phi_02": register_rule("phi_02", "phi_02: trans_v(t) & trans_v(s) & t.com = s.com -> t.mfg = s.mfg"),
    "phi_03": register_rule("phi_03", "phi_03: person_v(t) & person_v(s) & t.nation = s.nation & t.eid = s.eid & t.phone_cc = s.phone_cc -> edit(t.home, s.home) >= 0.8"),
    "phi_04": register_rule("phi_04", "phi_04@entity: person_v(t) & person_v(s) & t.status = 'prospect' & s.status = 'active' -> upto[status](t, s)"),
    "phi_05": register_rule("phi_05", "phi_05@entity: person_v(t) & person_v(s) & upto[status](t, s) -> upto[home](t, s)"),
    "phi_06": register_rule("phi_06", "phi_06@entity: store_v(t) & store_v(s) & t.location <> s.location & t.accu <= s.accu -> upto[location](t, s)"),
    "phi_09": register_rule("phi_09", "phi_09: trans_v(t) & trans_v(s) & t.com = s.com & t.ship = s.ship & t.pid = s.pid -> t.sid = s.sid"),
    "phi_10": register_rule("phi_10", "phi_10: trans_v(t) & trans_v(s) & store_v(a) & store_v(b) & t.com = s.com & t.ship = s.ship & t.sid = a.eid & s.sid = b.eid -> a.kind = b.kind"),
    "phi_12": register_rule("phi_12", "phi_12: store_v(t) & t.location = 'NATION_3' -> t.area_code = 13"),
    "phi_13": register_rule("phi_13", "phi_13: person_v(t) & person_v(s) & t.eid = s.eid & t.status = s.status -> t.home = s.home"),
    "phi_14": register_rule("phi_14", "phi_14: person_v(t) & person_v(s) & person_v(u) & upto[status](u, s) & t.spouse = s.eid & t.status = s.status & u.status = 'prospect' -> t.home = s.home"),
    "phi_15": register_rule("phi_15", "phi_15: person_v(t) & person_v(s) & t.name = s.name & t.home = s.home -> same(t, s)"),
    "phi_er": register_rule("phi_er", "phi_er: part_t(t) & part_ext(s) & t.cat = s.cat & t.brand = s.brand & token_jaccard(t.name, s.name) >= 0.9 -> t.year = s.year"),
    "phi_cr": register_rule("phi_cr", "phi_cr: part_ext(t) & part_ext(s) & t.name = s.name & t.cat = s.cat & t.brand = s.brand -> t.year = s.year"),
}
PATH_SQL = "from store_v t join her_key h on t.tid = h.tid join kg_edge e on e.src = h.vid and e.elabel = 'LOCATED_IN' join kg_vertex v on v.vid = e.dst"
PHI["phi_07"] = register_rule(
    "phi_07",
    "phi_07: store_v(t) & vertex(x) & match(t, x) & encodes(t.location, x.LOCATED_IN) -> t.location = value(x.LOCATED_IN)",
    f"select t.tid as t_tid {PATH_SQL} where not coalesce(t.location = v.vlabel, false)",
)
PHI["rule_path_value"] = register_rule(
    "rule_path_value",
    "r: store_v(t) & vertex(x) & match(t, x) & t.location = value(x.LOCATED_IN) -> t.kind = 'direct'",
    f"select distinct t.tid as t_tid {PATH_SQL} where t.location = v.vlabel and t.kind <> 'direct'",
)
register_rule("rule_her_key", "r: store_v(t) & vertex(x) & match(t, x) -> t.kind = 'outlet'", "select t.tid as t_tid from store_v t join her_key h on t.tid = h.tid where t.kind <> 'outlet'")
register_rule(
    "rule_path_match",
    "r: store_v(t) & vertex(x) & match(t, x) & encodes(t.area_code, x.LOCATED_IN/HAS_CODE) -> t.area_code = 15",
    "select distinct t.tid as t_tid, v.vlabel as l from store_v t join her_key h on t.tid = h.tid join kg_edge e on e.src = h.vid and e.elabel = 'LOCATED_IN' join kg_edge f on f.src = e.dst and f.elabel = 'HAS_CODE' join kg_vertex v on v.vid = f.dst where not coalesce(t.area_code = 15, false)".replace("select distinct t.tid as t_tid, v.vlabel as l", "select distinct t_tid from (select distinct t.tid as t_tid, v.vlabel as l") + ") z",
)


@query("phi_td", with_fixtures("select uid, latest_order from user_ext", "user_ext"))
def _(spark, d):
    o = fixture(spark, d, "orders")
    return o.groupBy("o_custkey").agg(F.max("o_orderkey").alias("latest_order")).select(F.concat(F.lit("C-"), F.col("o_custkey").cast("string")).alias("uid"), "latest_order")


@query("phi_mi", with_fixtures("select c_custkey, latest_order from customer left join user_ext on uid = concat('C-', cast(c_custkey as varchar))", "user_ext"))
def _(spark, d):
    c = fixture(spark, d, "customer")
    return c.join(fixture(spark, d, "user_ext"), F.concat(F.lit("C-"), F.col("c_custkey").cast("string")) == F.col("uid"), "left").select("c_custkey", "latest_order")


# measures of rules --------------------------------------------------------------------------------------
FD = from_fd("fd_nation_region", "person_v", ["nation"], "region")
MFG = from_fd("item_maker", "trans_v", ["true_item"], "mfg")


def stats_sql(rule: HybridRule) -> str:
    rel, xs, b = list(rule.variables().values())[0], [p.a for p in rule.body], rule.head.a
    on = " and ".join(f"t.{x} = s.{x}" for x in xs)
    return with_fixtures(f"select '{rule.name}' as rule, count(*) as premise, count(*) filter (t.{b} = s.{b}) as satisfied from {rel} t join {rel} s on {on} and t.tid <> s.tid where t.{b} is not null and s.{b} is not null", rel)


@query("rule_stats_group", stats_sql(FD))
def _(spark, d):
    return rule_stats(database(spark, d, "person_v"), FD)


@query("rule_stats_group_items", stats_sql(MFG))
def _(spark, d):
    return rule_stats(database(spark, d, "trans_v"), MFG)


P13 = PHI["phi_13"]


@query("rule_stats_pairs", with_fixtures("select 'phi_15' as rule, count(*) as premise, count(*) filter (t.eid = s.eid) as satisfied from person_v t join person_v s on t.name = s.name and t.home = s.home and t.tid <> s.tid", "person_v"))
def _(spark, d):
    return rule_stats(database(spark, d, "person_v"), PHI["phi_15"])


@query("rule_guarded_model", with_fixtures("""select 'model' as kind, count(*) as pairs, count(*) filter (t.true_eid = s.true_eid) as right_pairs from person_v t join person_v s on t.nation = s.nation and t.phone_cc = s.phone_cc and t.tid < s.tid and levenshtein(t.name, s.name) <= 1
 union all select 'guarded', count(*), count(*) filter (t.true_eid = s.true_eid) from person_v t join person_v s on t.nation = s.nation and t.phone_cc = s.phone_cc and t.tid < s.tid and levenshtein(t.name, s.name) <= 1 and t.spouse = s.spouse""", "person_v"))
def _(spark, d):
    p = stored(fixture(spark, d, "person_v").select("tid", "true_eid", "nation", "phone_cc", "name", "spouse").dropna(subset=["tid", "nation", "phone_cc", "name"]))
    one = counted_pairs(p, ["nation", "phone_cc"], "name", ["true_eid"])
    two = counted_pairs(p.where("spouse is not null"), ["nation", "phone_cc", "spouse"], "name", ["true_eid"])
    return one.select(F.lit("model").alias("kind"), "pairs", "right_pairs").unionByName(two.select(F.lit("guarded").alias("kind"), "pairs", "right_pairs"))


def one_edit_apart(values: DataFrame, keys: list[str], text: str) -> DataFrame:
    """(keys, a, b): all pairs of distinct texts under equal keys, both ways and with themselves, at an edit distance of one or less.

    Two such texts are equal after at most one character is taken out of each, so they share one of their shortened forms.
    """
    forms = F.expr(f"array_distinct(concat(array({text}), transform(sequence(0, length({text})), i -> concat(substring({text}, 1, i), substring({text}, i + 2)))))")
    filed = values.select(*keys, text, F.explode(forms).alias("form"))
    x, y = (filed.select(*keys, "form", F.col(text).alias(end)) for end in "ab")
    return x.join(y, [*keys, "form"]).select(*keys, "a", "b").distinct().where("levenshtein(a, b, 1) >= 0")


def counted_pairs(p: DataFrame, keys: list[str], text: str, right: list[str]) -> DataFrame:
    """(pairs, right_pairs): pairs of rows, t.tid < s.tid, with equal keys and texts at most one edit apart, and those equal on `right` too.

    Rows are counted by value; the ordered pairs of all rows less those of equal tids are twice the pairs asked for.
    """
    near = stored(one_edit_apart(p.select(*keys, text).distinct(), keys, text))

    def counts(more):
        known = p.dropna(subset=more) if more else p
        n = known.groupBy(*keys, *more, text).agg(F.count("*").alias("n"))
        x, y = (n.withColumnsRenamed({text: end, "n": f"n_{end}"}) for end in "ab")
        all_ = near.join(x, [*keys, "a"]).join(y, [*keys, *more, "b"]).agg(F.sum(F.expr("cast(n_a as decimal(19,0)) * n_b")).alias("n"))
        x, y = (known.select("tid", *keys, *more, F.col(text).alias(end)) for end in "ab")
        same = x.join(y, ["tid", *keys, *more]).where("levenshtein(a, b, 1) >= 0").agg(F.count("*").alias("m"))
        return all_.crossJoin(same).select(((F.coalesce("n", F.lit(0)) - F.col("m")) / 2).cast("bigint"))

    return counts([]).toDF("pairs").crossJoin(counts(right).toDF("right_pairs"))


# detection ----------------------------------------------------------------------------------------------
query("det_pairs", with_fixtures(to_sql(FD, "duck"), "person_v"))(violations(FD))


@query("det_groups", with_fixtures("select nation, count(*) as n, count(distinct region) as kinds from person_v where nation is not null and region is not null group by nation having count(distinct region) > 1", "person_v"))
def _(spark, d):
    return violating_groups(database(spark, d, "person_v"), FD).select("nation", "n", "kinds")


@query("det_cells", with_fixtures("""with c as (select nation, region, count(*) as n from person_v where nation is not null and region is not null group by nation, region),
 m as (select nation, max(n) as most, count(*) as kinds from c group by nation), tops as (select c.nation, count(*) as tops from c join m on c.nation = m.nation and c.n = m.most group by c.nation)
 select p.tid, 'region' as attr from person_v p join c on p.nation = c.nation and p.region = c.region join m on m.nation = c.nation join tops on tops.nation = c.nation where m.kinds > 1 and (c.n < m.most or tops > 1)""", "person_v"))
def _(spark, d):
    return minority_cells(fixture(spark, d, "person_v"), ["nation"], "region")


@query("det_cells_both", with_fixtures("select distinct t.tid, 'region' as attr from person_v t join person_v s on t.nation = s.nation and t.region <> s.region and t.tid <> s.tid where t.tid % 11 <> 0", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v")
    # a cell is in doubt if its group has two values; cells in the truth are cleared
    groups = p.where("nation is not null and region is not null").groupBy("nation").agg(F.min("region").alias("a"), F.max("region").alias("b")).where("a <> b").select("nation")
    doubt = p.where("region is not null").join(groups, "nation").select(F.array("tid").alias("tids"), F.lit("region").alias("attr"))
    return error_cells(doubt, p.where("tid % 11 = 0").select("tid", F.lit("region").alias("attr")))


@query("det_duplicates", with_fixtures(to_sql(PHI["phi_15"], "duck"), "person_v"))
def _(spark, d):
    return violations(PHI["phi_15"])(spark, d)


@query("det_conflicts", with_fixtures("select t.tid as t_tid, s.tid as s_tid from person_v t join person_v s on t.eid = s.eid and t.status = s.status and t.tid < s.tid where t.home <> s.home", "person_v"))
def _(spark, d):
    return detect(database(spark, d, "person_v"), P13).where("kind = 'conflict'").select(F.col("tids")[0].alias("t_tid"), F.col("tids")[1].alias("s_tid"))


@query("det_missing", with_fixtures("select t.tid as t_tid, s.tid as s_tid from person_v t join person_v s on t.eid = s.eid and t.status = s.status and t.tid < s.tid where t.home is null or s.home is null", "person_v"))
def _(spark, d):
    return detect(database(spark, d, "person_v"), P13).where("kind = 'missing'").select(F.col("tids")[0].alias("t_tid"), F.col("tids")[1].alias("s_tid"))


@query("det_stale", with_fixtures("select distinct a.tid from person_v a join stamped s on s.lo = a.tid and s.strict join person_v b on b.tid = s.hi where a.status <> b.status", "person_v", "stamped"))
def _(spark, d):
    p = fixture(spark, d, "person_v").select("tid", "status")
    s = fixture(spark, d, "stamped").where("strict")
    return s.join(p.withColumnsRenamed({"tid": "lo", "status": "a"}), "lo").join(p.withColumnsRenamed({"tid": "hi", "status": "b"}), "hi").where("a <> b").select(F.col("lo").alias("tid")).distinct()


DELTA = "tid % 13 = 0"


def incremental_groups(base: DataFrame, delta: DataFrame, x: str, b: str) -> DataFrame:
    """New violating pairs after inserts: the delta against the whole, in touched groups only."""
    whole = base.unionByName(delta)
    a = delta.select(F.col("tid").alias("t"), x, F.col(b).alias("bt"))
    o = whole.select(F.col("tid").alias("s"), x, F.col(b).alias("bs"))
    met = a.join(o, x).where("t <> s and (bt = bs) is false")
    return met.select(F.least("t", "s").alias("t_tid"), F.greatest("t", "s").alias("s_tid")).distinct()


@query("det_incremental_new", with_fixtures(f"select t.tid as t_tid, s.tid as s_tid from person_v t join person_v s on t.nation = s.nation and t.region <> s.region and t.tid < s.tid where t.{DELTA} or s.{DELTA}", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v").select("tid", "nation", "region")
    return incremental_groups(p.where(f"not ({DELTA})"), p.where(DELTA), "nation", "region")


@query("det_incremental_removed", with_fixtures("select t.tid as t_tid, s.tid as s_tid from person_v t join person_v s on t.nation = s.nation and t.region <> s.region and t.tid < s.tid where t.tid % 97 = 1 or s.tid % 97 = 1", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v").select("tid", "nation", "region")
    return incremental_groups(p.where("tid % 97 <> 1"), p.where("tid % 97 = 1"), "nation", "region")


def sql_baseline(rule: HybridRule):
    """The rule as plain Spark SQL text, with neither rewrite nor blocking."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rels = list(dict.fromkeys([*rule.variables().values(), "order_pair"]))
        return spark.sql(to_sql(rule, "spark", {r: "{" + r + "}" for r in rels} | {"orders": "{order_pair}"}), **{r: fixture(spark, sf_dir, r) for r in rels if r in "".join(rule.variables().values()) or "order_pair" in r})

    return run


for key in ("phi_13", "phi_15", "phi_12"):
    query(f"base_sql_rules_{key}", with_fixtures(to_sql(PHI[key], "duck"), *dict.fromkeys(PHI[key].variables().values()), "order_pair"))(sql_baseline(PHI[key]))
