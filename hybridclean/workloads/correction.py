"""Chase queries: a worked chain of interacting rules, resolution of conflicts, and correction of the fixtures."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..catalog import query
from ..chase import FixState, apply_fixes, cell_conflicts, cells_of, chase, chase_incremental, init_truth, resolve_mi, resolve_td
from ..closure import entity_closure
from ..fixtures import TEXTS, fixture, with_fixtures
from ..rules.ast import parse_rule
from ..rules.engine import Database

#: Five persons and two sales for each supplier.
TEXTS["chain_person"] = """
select s * 10 + k as tid, s * 10 + case when k <= 2 then k else k - 1 end as eid,
 concat(case when k = 1 then 'Lopez ' else 'Moreau ' end, s_name) as last, case when k <= 3 then 'Ana' else 'Ivo' end as first,
 case when k < 5 then concat(case when k = 1 then '7 Elm Way ' when k = 2 then '7 Way ' else '31 Oak Lane ' end, cast(s as varchar(20))) end as home,
 case when k <= 2 then 'single' when k <= 4 then 'married' end as status,
 case when k = 2 then s * 10 + 3 when k = 3 then s * 10 + 4 when k = 4 then s * 10 + 2 end as spouse,
 case when k <= 2 then concat('c1 ', cast(s as varchar(20))) when k <= 4 then concat('c2 ', cast(s as varchar(20))) end as context
from (select cast(s_suppkey as bigint) as s, s_name from {supplier}) p
cross join (select 1 as k union all select 2 as k union all select 3 as k union all select 4 as k union all select 5 as k) v
"""
TEXTS["chain_sale"] = """
select s * 10 + 5 + k as tid, s * 10 + k as eid, cast(s as varchar(20)) as store,
 concat('Lamp 9 (Discount ', case when k = 1 then 'ID ' else 'Code ' end, cast(s % 97 as varchar(20)), ')') as item, 40 as day
from (select cast(s_suppkey as bigint) as s from {supplier}) p cross join (select 1 as k union all select 2 as k) v
"""
CHAIN_RULES = [
    "er_code: sales(t) & sales(s) & t.store = s.store & t.day = s.day & same_code(t.item, s.item) -> same(t, s)",
    "cr_home: persons(t) & persons(s) & t.eid = s.eid & t.context = s.context -> t.home = s.home",
    "td_status@entity: persons(t) & persons(s) & t.status = 'single' & s.status = 'married' -> before[home](t, s)",
    "mi_spouse: persons(t) & persons(s) & persons(u) & before[home](u, s) & s.spouse = t.eid -> t.home = s.home",
    "er_home: persons(t) & persons(s) & t.last = s.last & t.first = s.first & t.home = s.home -> same(t, s)",
]


def chain(spark, d):
    persons, sales = fixture(spark, d, "chain_person"), fixture(spark, d, "chain_sale")
    db = Database({"persons": persons, "sales": sales})
    known = cells_of(persons.withColumn("home", F.when(F.col("tid") % 10 != 2, F.col("home"))), "persons", ["last", "first", "home", "status", "spouse", "context"])
    return db, [parse_rule(r) for r in CHAIN_RULES], init_truth(spark, known.unionByName(cells_of(sales, "sales", ["store", "item", "day"])))


def chain_rows(result):
    """Homes of all persons, and entity groups, as (kind, id, value)."""
    homes = result.state.cells.where("rel = 'persons' and attr = 'home'").select(F.lit("home").alias("kind"), F.col("tid").alias("id"), "value")
    groups = entity_closure(result.state.same, "a", "b").select(F.lit("entity").alias("kind"), F.col("node").alias("id"), F.col("rep").cast("string").alias("value"))
    return homes.unionByName(groups)


def chain_sql(homes, entities):
    """SQL of homes and entities of each supplier, (last digit of the id, text before the key) and (digit, digit of the group)."""
    rows = [f"select 'home' as kind, s * 10 + {k} as id, concat('{home} ', cast(s as varchar)) as value from s" for k, home in homes]
    rows += [f"select 'entity', s * 10 + {k}, cast(s * 10 + {rep} as varchar) from s" for k, rep in entities]
    return "with s as (select cast(s_suppkey as bigint) as s from supplier)\n" + " union all ".join(rows)


HOMES, ONE = [(1, "7 Elm Way"), (2, "7 Elm Way"), (3, "31 Oak Lane"), (4, "31 Oak Lane")], [(1, 1), (2, 1)]
FULL = chain_sql([*HOMES, (5, "31 Oak Lane")], [*ONE, (3, 3), (4, 3)])
for name, variant, sql in (("chase_demo", "unified", FULL), ("chase_demo_staged", "staged", FULL), ("chase_demo_single_pass", "single_pass", chain_sql(HOMES, ONE))):
    query(name, sql)(lambda spark, d, variant=variant: chain_rows(chase(*chain(spark, d), variant=variant)))


@query("chase_no_truth", "select 'x' as kind, cast(1 as bigint) as id, 'x' as value where false")
def _(spark, d):
    db, rules, truth = chain(spark, d)
    return chain_rows(chase(db, rules, FixState(truth.cells.where("false"), truth.same, truth.orders, truth.rejected)))


#: A pair each way for each supplier: of every three suppliers one has equal confidences, one trusts the way back.
TEXTS["chain_pair"] = """
select 'status' as attr, s * 10 + k as lo, s * 10 + 3 - k as hi, k = 1 as strict, case when s % 3 = 0 then 0.5 when (s % 3 = 1) = (k = 1) then 0.8 else 0.3 end as confidence
from (select cast(s_suppkey as bigint) as s from {supplier}) p cross join (select 1 as k union all select 2 as k) v
"""


@query("chase_resolve_td", "select 'status' as attr, s * 10 + k as lo, s * 10 + 3 - k as hi, k = 1 as strict, cast(case when s % 3 = 0 then 0.5 else 0.8 end as decimal(2,1)) as confidence from (select cast(s_suppkey as bigint) as s, case when s_suppkey % 3 = 2 then 2 else 1 end as k from supplier) x")
def _(spark, d):
    return resolve_td(fixture(spark, d, "chain_pair")).withColumn("confidence", F.col("confidence").cast("decimal(2,1)"))


#: Three values for a cell of each supplier, two of them equally strong; those of even keys are weaker than the third.
TEXTS["chain_candidate"] = """
select 'supplier' as rel, s as tid, 'a' as attr, concat(case when k = 1 then 'alpha ' when k = 2 then 'gamma ' else 'beta ' end, s_name) as value, case when k > 1 then 0.7 when s % 2 = 0 then 0.9 else 0.2 end as strength
from (select cast(s_suppkey as bigint) as s, s_name from {supplier}) p cross join (select 1 as k union all select 2 as k union all select 3 as k) v
"""


@query("chase_resolve_mi", "select 'supplier' as rel, cast(s_suppkey as bigint) as tid, 'a' as attr, concat(case when s_suppkey % 2 = 0 then 'alpha ' else 'beta ' end, s_name) as value from supplier")
def _(spark, d):
    return resolve_mi(fixture(spark, d, "chain_candidate"))


SEED = "tid % 11 = 0"
FD_RULES = ["cr_region: person_v(t) & person_v(s) & t.nation = s.nation -> t.region = s.region", "cr_code: person_v(t) & person_v(s) & t.nation = s.nation -> t.phone_cc = s.phone_cc"]


def people(spark, d):
    p = fixture(spark, d, "person_v")
    db = Database({"person_v": p.select("tid", "eid", "nation", "region", "phone_cc", "status", "home")})
    seed = cells_of(p.where(SEED).select("tid", F.col("true_region").alias("region"), F.col("true_phone_cc").alias("phone_cc")), "person_v", ["region", "phone_cc"])
    names = cells_of(p.select("tid", F.col("true_nation").alias("nation")), "person_v", ["nation"])
    return p, db, init_truth(spark, seed.unionByName(names))


@query("chase_init_truth", with_fixtures(f"select 'person_v' as rel, tid, 'region' as attr, true_region as value from person_v where {SEED} union all select 'person_v', tid, 'phone_cc', cast(true_phone_cc as varchar) from person_v where {SEED} union all select 'person_v', tid, 'nation', true_nation from person_v", "person_v"))
def _(spark, d):
    return people(spark, d)[2].cells.select("rel", "tid", "attr", "value")


FIXED = f"select p.tid, coalesce(s.region, case when p.{SEED} then p.true_region end) as region, coalesce(s.cc, case when p.{SEED} then p.true_phone_cc end) as phone_cc from person_v p left join (select true_nation, min(true_region) as region, min(true_phone_cc) as cc from person_v where {SEED} group by true_nation) s on s.true_nation = p.true_nation"


@query("chase_full", with_fixtures(f"select tid, region, phone_cc from ({FIXED}) x", "person_v"))
def _(spark, d):
    """Regions and phone codes validated from the seed by two dependencies on trusted nations."""
    _, db, truth = people(spark, d)
    cells = chase(db, [parse_rule(r) for r in FD_RULES], truth).state.cells
    region = cells.where("attr = 'region'").select("tid", F.col("value").alias("region"))
    return db.relations["person_v"].select("tid").join(region, "tid", "left").join(cells.where("attr = 'phone_cc'").select("tid", F.col("value").cast("int").alias("phone_cc")), "tid", "left")


@query("chase_incremental", with_fixtures(f"select tid, region, phone_cc from ({FIXED}) x", "person_v"))
def _(spark, d):
    """Half of the seed first, the rest as an update: the same fixes."""
    _, db, truth = people(spark, d)
    rules = [parse_rule(r) for r in FD_RULES]
    late = "attr <> 'nation' and tid % 2 = 1"
    first = chase(db, rules, FixState(truth.cells.where(f"not ({late})"), truth.same, truth.orders, truth.rejected))
    cells = chase_incremental(db, rules, first, truth.cells.where(late)).state.cells
    region = cells.where("attr = 'region'").select("tid", F.col("value").alias("region"))
    return db.relations["person_v"].select("tid").join(region, "tid", "left").join(cells.where("attr = 'phone_cc'").select("tid", F.col("value").cast("int").alias("phone_cc")), "tid", "left")


@query("chase_apply", with_fixtures(f"select p.tid, coalesce(x.region, p.region) as region from person_v p join ({FIXED}) x on p.tid = x.tid", "person_v"))
def _(spark, d):
    _, db, truth = people(spark, d)
    return apply_fixes(db, chase(db, [parse_rule(r) for r in FD_RULES], truth).state)["person_v"].select("tid", "region")


@query("chase_validity", with_fixtures("select eid, count(distinct region) as kinds from person_v where region is not null group by eid having count(distinct region) > 1", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v").where("region is not null").select(F.lit("person_v").alias("rel"), F.col("eid").alias("tid"), F.lit("region").alias("attr"), F.col("region").alias("value"))
    return cell_conflicts(p).select(F.col("tid").alias("eid"), "kinds")


@query("chase_entity_closure", with_fixtures("with recursive e as (select distinct least(t.eid, s.eid) as a, greatest(t.eid, s.eid) as b from person_v t join person_v s on t.spouse = s.true_eid and t.eid <> s.eid), b as (select a, b from e union select b, a from e), r as (select a as node, a as rep from b union select b.b, r.rep from r join b on b.a = r.node) select node, min(rep) as rep from r group by node", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v").select("eid", "true_eid", "spouse")
    e = p.alias("t").join(p.alias("s"), F.expr("t.spouse = s.true_eid and t.eid <> s.eid")).select(F.col("t.eid").alias("src"), F.col("s.eid").alias("dst")).distinct()
    return entity_closure(e)
