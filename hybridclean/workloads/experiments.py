"""The experiment workloads: accuracy of detection and correction by workload, variant and baseline; times; review cycles."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..baselines import forest_cleaner, mine_denials, text_repairs
from ..catalog import query
from ..chase import cells_of, chase, init_truth
from ..discover import Config, discover_groups
from ..fixtures import fixture, with_fixtures
from ..measures import gain, prf, prf_fix, ratios
from ..quality import RefCheck, UniqueCheck, assess, fresh_check, null_check, pattern_check, range_check, rule_check
from ..rules.ast import parse_rule
from ..rules.engine import Database, detect, detect_incremental, majority_fixes, to_sql, violating_groups, walk
from ..store import block_directory, blocks_meeting, link_attributes, locality_codes, remap_fraction, signature
from ..temporal import RankModel, orders_from_time
from . import rules as _rules  # noqa: F401  (defines the match table)

# one cell task: (relation, attribute, its truth, way, how)
NAME = r"^([A-Za-z]+)"
TASKS = {
    "w01": [("person_v", "name", "true_name", "fd", ["eid"])],
    "w02": [("store_v", "location", "true_location", "graph", ["LOCATED_IN"]), ("store_v", "area_code", "true_area_code", "fd", ["location"])],
    "w03": [("trans_v", "gross_u", "true_gross_u", "formula", "net_m * (100 + tax_pct)")],
    "w05": [("person_v", "home", "true_home", "fd", ["eid", "status"])],
    "w06": [("person_v", "region", "true_region", "fd", ["nation"]), ("person_v", "nation", "true_nation", "fd", ["eid"])],
    "w07": [("store_v", "name", "true_name", "typo", None)],
    "w09": [("person_v", "phone_cc", "true_phone_cc", "fd", ["nation"])],
    "w10": [("person_v", "name", "true_name", "typo", None)],
    "w11": [("trans_v", "net_m", "true_net_m", "formula", "gross_u div (100 + tax_pct)"), ("trans_v", "mfg", "true_mfg", "fd", ["true_item"])],
}
TASKS["w04"] = [t for k in ("w01", "w02", "w03") for t in TASKS[k]]
TASKS["w08"] = [t for k in ("w05", "w06", "w07") for t in TASKS[k]]
TASKS["w12"] = [t for k in ("w09", "w10", "w11") for t in TASKS[k]]
MODELLED = ("typo", "graph")


def typo_fixes(df: DataFrame, attr: str) -> DataFrame:
    """(tid, value): a rare first word within two edits of a much more frequent one gives way to it. Words are few: they are broadcast."""
    word = F.regexp_extract(attr, NAME, 1)
    n = df.where(F.col(attr).isNotNull()).groupBy(word.alias("w")).agg(F.count("*").alias("n"))
    near = n.alias("a").join(n.alias("b"), F.expr("b.n > 2 * a.n and levenshtein(a.w, b.w) <= 2")).groupBy("a.w").agg(F.max_by("b.w", F.struct("b.n", "b.w")).alias("to"))
    met = df.withColumn("w", word).join(F.broadcast(near), "w")
    return met.select("tid", F.concat("to", F.expr(f"substr({attr}, length(w) + 1)")).alias("value"))


def fixes(spark, d, task) -> DataFrame:
    """(tid, value) of the cells that the task's rule corrects."""
    rel, attr, _, way, how = task
    df = fixture(spark, d, rel)
    if way == "fd":
        return majority_fixes(df, how, attr)
    if way == "typo":
        return typo_fixes(df, attr)
    if way == "formula":
        return df.withColumn("__v", F.expr(how)).where(f"__v is not null and not ({attr} <=> __v)").select("tid", F.col("__v").cast("string").alias("value"))
    db = Database({}, edges=fixture(spark, d, "kg_edge"), vertices=fixture(spark, d, "kg_vertex"))
    ends = walk(db, "x", how, "value").groupBy("x__vid").agg(F.min("value").alias("value"), F.count("*").alias("k")).where("k = 1")
    met = df.select("tid", attr).join(fixture(spark, d, "her_key"), "tid").join(ends, F.col("vid") == F.col("x__vid"))
    return met.where(f"not ({attr} <=> value)").select("tid", "value")


def fixes_sql(task) -> str:
    rel, attr, _, way, how = task
    if way == "fd":
        xs = ", ".join(how)
        known = " and ".join(f"{x} is not null" for x in [*how, attr])
        on = " and ".join(f"p.{x} = t.{x}" for x in how)
        return f"select p.tid, cast(t.top as varchar) as value from {rel} p join (select {xs}, max({attr}) as top from (select {xs}, {attr}, n, max(n) over (partition by {xs}) as m from (select {xs}, {attr}, count(*) as n from {rel} where {known} group by {xs}, {attr}) a) b where n = m group by {xs} having count(*) = 1) t on {on} where p.{attr} is distinct from t.top"
    if way == "typo":
        return f"select p.tid, t.w2 || substr(p.{attr}, length(t.w1) + 1) as value from {rel} p join (select a.w as w1, arg_max(b.w, (b.n, b.w)) as w2 from (select regexp_extract({attr}, '{NAME}', 1) as w, count(*) as n from {rel} where {attr} is not null group by 1) a join (select regexp_extract({attr}, '{NAME}', 1) as w, count(*) as n from {rel} where {attr} is not null group by 1) b on b.n > 2 * a.n and levenshtein(a.w, b.w) <= 2 group by a.w) t on regexp_extract(p.{attr}, '{NAME}', 1) = t.w1"
    if way == "formula":
        text = how.replace(" div ", " // ")
        return f"select tid, cast({text} as varchar) as value from {rel} where ({text}) is not null and {attr} is distinct from ({text})"
    return f"select tid, value from (select t.tid, t.{attr}, min(v.vlabel) as value, count(distinct v.vlabel) as k from {rel} t join her_key h on t.tid = h.tid join kg_edge e on e.src = h.vid and e.elabel = '{how[0]}' join kg_vertex v on v.vid = e.dst group by t.tid, t.{attr}) z where k = 1 and {attr} is distinct from value"


RELS = ("person_v", "store_v", "trans_v", "kg_edge", "kg_vertex", "her_key")


def cells_sql(tasks, variant: str) -> str:
    """Cells found and wrong, with the value given and the true one."""
    parts = []
    for t in tasks:
        rel, attr, true, way, _ = t
        given = "select cast(null as bigint) as tid, cast(null as varchar) as value where false" if variant == "no_models" and way in MODELLED else fixes_sql(t)
        parts.append(f"select '{rel}.{attr}' as cell, coalesce(f.tid, w.tid) as tid, f.tid as ft, f.value as value, w.tid as wt, w.truth as truth from ({given}) f full join (select tid, cast({true} as varchar) as truth from {rel} where {attr} is distinct from {true}) w on f.tid = w.tid")
    return " union all ".join(parts)


def accuracy_sql(name: str) -> str:
    rows = []
    for variant in ("unified", "no_models"):
        for stage, hit in (("detect", "ft is not null and wt is not null"), ("correct", "ft is not null and wt is not null and value = truth")):
            rows.append(f"select '{variant}' as variant, '{stage}' as stage, count(ft) as found, count(wt) as wrong, count(*) filter ({hit}) as hit from ({cells_sql(TASKS[name], variant)}) c_{variant}_{stage}")
    measure = "case when found > 0 then round(hit / found, 6) end as precision, case when wrong > 0 then round(hit / wrong, 6) end as recall, case when found + wrong > 0 then round(2.0 * hit / (found + wrong), 6) end as f1"
    return with_fixtures(f"select variant, stage, found, wrong, hit, {measure} from ({' union all '.join(rows)}) r", *RELS)


def accuracy(spark, d, name: str) -> DataFrame:
    """(variant, stage, found, wrong, hit, precision, recall, f1) of a workload, with and without the rules that use models."""
    out = []
    for variant in ("unified", "no_models"):
        given, wrong = [], []
        for t in TASKS[name]:
            rel, attr, true, way, _ = t
            cell = F.lit(f"{rel}.{attr}").alias("cell")
            wrong.append(fixture(spark, d, rel).where(f"not ({attr} <=> {true})").select(cell, "tid", F.col(true).cast("string").alias("truth")))
            if variant == "unified" or way not in MODELLED:
                given.append(fixes(spark, d, t).select(cell, "tid", "value"))
        w = reduce(DataFrame.unionByName, wrong)
        g = reduce(DataFrame.unionByName, given) if given else spark.createDataFrame([], "cell string, tid bigint, value string")
        for stage, table in (("detect", prf(g, w, ["cell", "tid"])), ("correct", prf_fix(g, w, ["cell", "tid"]))):
            out.append(table.select(F.lit(variant).alias("variant"), F.lit(stage).alias("stage"), "*"))
    return reduce(DataFrame.unionByName, out)


for name in sorted(TASKS):
    query(f"wl_{name}", accuracy_sql(name))(lambda spark, d, name=name: accuracy(spark, d, name))


@query("wl_model_gain", f"with a as ({accuracy_sql('w08')}) select 'w08' as workload, stage, round(coalesce(max(f1) filter (variant = 'unified'), 0) - coalesce(max(f1) filter (variant = 'no_models'), 0), 6) as gain from a group by stage")
def _(spark, d):
    """What the rules with models add to f1."""
    a = accuracy(spark, d, "w08").withColumn("workload", F.lit("w08"))
    return gain(a.where("variant = 'unified'"), a.where("variant = 'no_models'"), ["workload", "stage"])


# correction by chase: variants and baselines from one seed ----------------------------------------------------
SEED = "tid % 11 = 0"
EC_RULES = ["mi_nation: person_v(t) & person_v(s) & t.eid = s.eid -> t.nation = s.nation", "cr_region: person_v(t) & person_v(s) & t.nation = s.nation -> t.region = s.region", "cr_code: person_v(t) & person_v(s) & t.nation = s.nation -> t.phone_cc = s.phone_cc"]
EC_ATTRS = ["nation", "region", "phone_cc"]
DERIVED = f"""s as (select * from person_v where {SEED}), n as (select distinct eid, true_nation as v from s), r as (select distinct true_nation as nation, true_region as region, true_phone_cc as code from s),
 c as (select p.*, n.v as dn, r.region as dr, r.code as dc from person_v p left join n on p.eid = n.eid left join r on r.nation = n.v where not (p.{SEED}))"""


def ec_sql(variant: str) -> str:
    parts = []
    for attr, got in (("nation", "dn"), ("region", "dr" if variant != "single_pass" else "cast(null as varchar)"), ("phone_cc", "cast(dc as varchar)" if variant != "single_pass" else "cast(null as varchar)")):
        wrong = f"{attr} is distinct from true_{attr}"
        given = f"({got} is not null and cast({attr} as varchar) is distinct from {got})"
        parts.append(f"select '{variant}' as variant, '{attr}' as attr, count(*) filter ({given}) as found, count(*) filter ({wrong}) as wrong, count(*) filter ({given} and {wrong} and {got} = cast(true_{attr} as varchar)) as hit from c")
    return " union all ".join(parts)


MEASURED = "case when found > 0 then round(hit / found, 6) end as precision, case when wrong > 0 then round(hit / wrong, 6) end as recall, case when found + wrong > 0 then round(2.0 * hit / (found + wrong), 6) end as f1"
VARIANTS = ("unified", "staged", "single_pass", "no_models")


def ec_measures(cells: DataFrame, p: DataFrame, variant: str) -> DataFrame:
    """Measures by attribute of the values given to cells outside the seed."""
    stored = reduce(DataFrame.unionByName, [p.where(f"not ({SEED})").select("tid", F.lit(a).alias("attr"), F.col(a).cast("string").alias("had"), F.col(f"true_{a}").cast("string").alias("truth")) for a in EC_ATTRS])
    met = stored.join(cells.select("tid", "attr", "value"), ["tid", "attr"], "left")
    n = met.groupBy("attr").agg(F.count_if(F.expr("value is not null and not (had <=> value)")).alias("found"), F.count_if(F.expr("not (had <=> truth)")).alias("wrong"), F.count_if(F.expr("not (had <=> value) and not (had <=> truth) and value = truth")).alias("hit"))
    return n.select(F.lit(variant).alias("variant"), "attr", "found", "wrong", "hit", *ratios(F.col("found"), F.col("wrong"), F.col("hit")))


def ec_state(spark, d):
    p = fixture(spark, d, "person_v")
    db = Database({"person_v": p.select("tid", "eid", *EC_ATTRS)})
    return p, db, init_truth(spark, cells_of(p.where(SEED).select("tid", *(F.col(f"true_{a}").alias(a) for a in EC_ATTRS)), "person_v", EC_ATTRS))


for variant in VARIANTS:
    @query(f"wl_w17_{variant}", with_fixtures(f"with {DERIVED} select variant, attr, found, wrong, hit, {MEASURED} from ({ec_sql(variant)}) e", "person_v"))
    def _(spark, d, variant=variant):
        """Accuracy of correction from a seed of known rows: unified and staged agree, a single pass misses what waits for other tasks."""
        p, db, truth = ec_state(spark, d)
        return ec_measures(chase(db, [parse_rule(r) for r in EC_RULES], truth, variant=variant).state.cells, p, variant)


@query("wl_w18_interaction_gain", with_fixtures(f"with {DERIVED}, e as (select variant, attr, {MEASURED} from ({ec_sql('unified')} union all {ec_sql('single_pass')}) x) select attr, round(coalesce(max(f1) filter (variant = 'unified'), 0) - coalesce(max(f1) filter (variant = 'single_pass'), 0), 6) as gain from e group by attr", "person_v"))
def _(spark, d):
    p, db, truth = ec_state(spark, d)
    rules = [parse_rule(r) for r in EC_RULES]
    a, b = (ec_measures(chase(db, rules, truth, variant=v).state.cells, p, v) for v in ("unified", "single_pass"))
    return gain(a, b, ["attr"])


@query("base_text_repair")
def _(spark, d):
    """Stand-in for the text-to-text repairer, measured as the chase is."""
    p = fixture(spark, d, "person_v")
    given = [text_repairs(p, p.where(SEED), ["nation", "segment", "phone_cc"], a, f"true_{a}").withColumn("attr", F.lit(a)) for a in EC_ATTRS]
    return ec_measures(reduce(DataFrame.unionByName, given), p, "text_repair")


@query("base_forest_repair")
def _(spark, d):
    """Stand-in for the feature-forest cleaner, measured as the chase is."""
    p = fixture(spark, d, "person_v")
    given = [forest_cleaner(p, a, f"true_{a}", [b for b in EC_ATTRS if b != a], SEED).withColumn("attr", F.lit(a)) for a in EC_ATTRS]
    return ec_measures(reduce(DataFrame.unionByName, given), p, "forest")


@query("base_evidence_rules")
def _(spark, d):
    """Dependencies the evidence-set miner finds on all pairs of persons."""
    found = mine_denials(fixture(spark, d, "person_v"), ["nation", "region", "segment", "status"], Config(confidence=0.99, longest=2))
    return spark.createDataFrame([(",".join(b), h) for b, h in found], "body string, head string")


# discovery by workload ----------------------------------------------------------------------------------------
SPACES = {"w04": ("store_v", ["location", "area_code", "kind", "name"]), "w08": ("person_v", ["nation", "region", "segment", "phone_cc"]), "w12": ("trans_v", ["com", "mfg", "tax_pct"])}


def fd_sql(rel: str, attrs: list[str], least: float) -> str:
    one = " union all ".join(
        f"select '{a}_gives_{b}' as rule, sum(agree) as agree, sum(n * (n - 1)) as premise from (select {a}, sum(n) as n, sum(n * (n - 1)) as agree from (select {a}, {b}, count(*) as n from {rel} where {a} is not null and {b} is not null group by {a}, {b}) x group by {a}) y"
        for a in attrs for b in attrs if a != b
    )
    return with_fixtures(f"select rule, round(agree / premise, 6) as confidence from ({one}) z where agree > 0 and agree / premise >= {least}", rel)


for name, (rel, attrs) in SPACES.items():
    @query(f"wl_w13_{name}", fd_sql(rel, attrs, 0.9))
    def _(spark, d, rel=rel, attrs=attrs):
        """Rules found on all rows at confidence 0.9."""
        found = discover_groups(fixture(spark, d, rel), rel, attrs, Config(confidence=0.9, longest=1))
        return spark.createDataFrame([(m.rule.name, round(m.confidence, 6)) for m in found], "rule string, confidence double")


@query("meas_rule_count", f"select 'w08' as workload, count(*) as rules from ({fd_sql(*SPACES['w08'], 0.9)}) a")
def _(spark, d):
    rel, attrs = SPACES["w08"]
    return spark.createDataFrame([("w08", len(discover_groups(fixture(spark, d, rel), rel, attrs, Config(confidence=0.9, longest=1))))], "workload string, rules bigint")


# detection: updates, ranking, review cycles -------------------------------------------------------------------
UPDATED = parse_rule("upd_home: person_v(t) & person_v(s) & t.eid = s.eid & t.status = s.status & t.asof_day <= s.asof_day -> t.home = s.home")
AFTER = "select tid, eid, status, asof_day, case when tid % 5 = 1 then true_home else home end as home from person_v where tid % 7 <> 3"
BEFORE = "select tid, eid, status, asof_day, home from person_v where tid % 5 <> 2"


@query("det_incremental_rule", with_fixtures(f"with b as ({BEFORE}), a as ({AFTER}), vb as ({to_sql(UPDATED, 'duck', {'person_v': 'b'})}), va as ({to_sql(UPDATED, 'duck', {'person_v': 'a'})}) select '+' as sign, t_tid, s_tid from (select * from va except select * from vb) x union all select '-', t_tid, s_tid from (select * from vb except select * from va) y", "person_v"))
def _(spark, d):
    """Inserts, deletions and changes at once; what an update takes away and brings again is left out."""
    p = fixture(spark, d, "person_v")
    b, a = (spark.sql(t.replace("from person_v", "from {person_v}"), person_v=p) for t in (BEFORE, AFTER))
    changed = a.exceptAll(b)
    gone = b.join(a.select("tid"), "tid", "left_anti")
    found = detect_incremental(Database({"person_v": b}), UPDATED, {"person_v": changed}, {"person_v": gone})
    net = found.groupBy("tids").agg(F.sum(F.expr("case when sign = '+' then 1 else -1 end")).alias("n")).where("n <> 0")
    return net.select(F.when(F.col("n") > 0, "+").otherwise("-").alias("sign"), F.col("tids")[0].alias("t_tid"), F.col("tids")[1].alias("s_tid"))


@query("meas_rank_model")
def _(spark, d):
    """F of the ranker on in-entity pairs against the true order; pairs with stamps train it."""
    p = fixture(spark, d, "person_v")
    known = orders_from_time(p, fixture(spark, d, "cell_time").where("attr = 'status'"))
    model = RankModel("status", ["accu_c", "asof_day"]).fit(p, known)
    told = model.predict_pairs(p).select("lo", "hi")
    r = p.select("tid", "true_rank")
    truth = p.alias("a").join(p.alias("b"), F.expr("a.eid = b.eid and a.true_rank < b.true_rank and a.status is not null and b.status is not null")).select(F.col("a.tid").alias("lo"), F.col("b.tid").alias("hi"))
    del r
    return prf(told, truth, ["lo", "hi"])


@query("wl_w21_review", with_fixtures("""with bad as (select tid, region, true_region, nation, eid from person_v where nation is not null and region is not null and nation in (select nation from person_v group by nation having count(distinct region) > 1)),
 top as (select nation, max(region) as top from (select nation, region, n, max(n) over (partition by nation) as m from (select nation, region, count(*) as n from person_v where nation is not null and region is not null group by nation, region) a) b where n = m group by nation having count(*) = 1)
 select 1 as cycle, (select count(*) from bad) as flagged, (select count(*) from bad join top using (nation) where region <> top) as asked, (select count(*) from bad join top using (nation) where region <> top and region <> true_region) as confirmed, round((select count(*) from bad) / (select count(*) from bad join top using (nation) where region <> top), 6) as effort""", "person_v"))
def _(spark, d):
    """A review cycle: cells of broken groups are flagged; people are asked only where the majority disagrees, and confirm real errors."""
    p = fixture(spark, d, "person_v")
    rule = parse_rule("fd: person_v(t) & person_v(s) & t.nation = s.nation -> t.region = s.region")
    broken = violating_groups(Database({"person_v": p}), rule)
    flagged = p.where("region is not null").join(broken.select("nation"), "nation")
    asked = majority_fixes(p.where("region is not null"), ["nation"], "region").select("tid")
    n = flagged.join(asked.withColumn("q", F.lit(1)), "tid", "left").agg(F.count("*").alias("flagged"), F.count("q").alias("asked"), F.count_if(F.expr("q = 1 and region <> true_region")).alias("confirmed"))
    return n.select(F.lit(1).alias("cycle"), "flagged", "asked", "confirmed", F.round(F.col("flagged") / F.col("asked"), 6).alias("effort"))


# quality and storage ------------------------------------------------------------------------------------------
ASSESSED = """select 'region' as attr, 'completeness' as dimension, count(region) as good, count(*) as rows from person_v
 union all select 'phone_cc', 'validity', count(*) filter (phone_cc between 10 and 20), count(*) from person_v
 union all select 'name', 'validity', count(*) filter (name like 'Customer#%'), count(*) from person_v
 union all select 'asof_day', 'timeliness', count(*) filter (asof_day >= 30), count(*) from person_v
 union all select 'spouse', 'consistency', count(*) filter (spouse <> true_eid), count(*) from person_v
 union all select 'nation', 'consistency', count(*) filter (nation in (select n_name from nation)), count(*) from person_v
 union all select 'tid', 'validity', (select count(*) from (select tid from person_v group by tid having count(*) = 1) u), count(*) from person_v"""


@query("quality_templates", with_fixtures(f"select attr, dimension, good, rows, round(good / rows, 6) as score from ({ASSESSED}) a", "person_v"))
def _(spark, d):
    checks = [null_check("region"), range_check("phone_cc", 10, 20), pattern_check("name", "^Customer#"), fresh_check("asof_day", 30), rule_check("spouse", "spouse <> true_eid"), RefCheck("nation", fixture(spark, d, "nation").select("n_name")), UniqueCheck("tid")]
    return assess(fixture(spark, d, "person_v"), checks)


@query("store_directory", "select count(*) as found from orders where o_orderkey between 100 and 400")
def _(spark, d):
    """Rows of a key range, read only from the blocks whose range meets it."""
    o = fixture(spark, d, "orders")
    met = blocks_meeting(block_directory(o, "o_orderkey", 8), 100, 400).agg(F.min("low").alias("low"), F.max("high").alias("high"))
    return o.join(F.broadcast(met), F.col("o_orderkey").between(F.col("low"), F.col("high"))).where("o_orderkey between 100 and 400").agg(F.count("*").alias("found"))


@query("store_ring")
def _(spark, d):
    """Share of keys that move when a ring of four nodes gains a fifth (about a fifth is the least possible)."""
    nodes = ["n0", "n1", "n2", "n3"]
    return remap_fraction(fixture(spark, d, "customer"), "c_custkey", nodes, [*nodes, "n4"])


@query("store_links")
def _(spark, d):
    """Attributes of two tables whose value sets resemble each other."""
    c, p, s = (fixture(spark, d, n) for n in ("nation", "person_v", "store_v"))
    left = signature(p, "true_nation").unionByName(signature(s, "true_location")).unionByName(signature(p, "segment"))
    return link_attributes(left, signature(c, "n_name"))


@query("store_locality")
def _(spark, d):
    """Rows by spectral code of their numeric features."""
    return locality_codes(fixture(spark, d, "part").select("p_partkey", "p_size", "p_retailprice"), ["p_size", "p_retailprice"], 2).groupBy("locality").agg(F.count("*").alias("rows"))
