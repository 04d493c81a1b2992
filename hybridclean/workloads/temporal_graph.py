"""Timeliness, graph and imputation methods as named queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..catalog import query
from ..fixtures import fixture, with_fixtures
from ..graph import ends, her_simulation, her_text, learn_paths, predict, strengths, strongest
from ..session import stored
from ..temporal import RankModel, close_orders, current_values, order_conflicts, orders_from_time, stale_cells


@query("time_orders_stamped", with_fixtures("select lo, hi, strict from stamped", "stamped"))
def _(spark, d):
    return orders_from_time(fixture(spark, d, "person_v"), fixture(spark, d, "cell_time").where("attr = 'status'"))


NEXT = "select event_id as lo, lead(event_id) over (partition by user_id order by event_id) as hi, event_id % 3 <> 0 as strict from {events}"


@query("time_closure", """with e as (select event_id, user_id, sum(case when event_id % 3 <> 0 then 1 else 0 end) over (partition by user_id order by event_id) - case when event_id % 3 <> 0 then 1 else 0 end as steps from events)
 select a.event_id as lo, b.event_id as hi, b.steps > a.steps as strict from e a join e b on a.user_id = b.user_id and a.event_id < b.event_id""")
def _(spark, d):
    """Closure of each user's chain of events, from its steps alone."""
    return close_orders(spark.sql(NEXT, events=fixture(spark, d, "events")).where("hi is not null"))


@query("time_conflicts", with_fixtures("with p as (select lo, hi, strict from stamped union all select hi, lo, false from stamped where strict and lo % 7 = 3) select distinct a.lo as a, a.hi as b from p a join p b on a.lo = b.hi and a.hi = b.lo and a.lo < a.hi and (a.strict or b.strict)", "stamped"))
def _(spark, d):
    s = fixture(spark, d, "stamped")
    return order_conflicts(s.unionByName(s.where("strict and lo % 7 = 3").selectExpr("hi as lo", "lo as hi", "false as strict"))).distinct()


@query("time_current_value", with_fixtures("select eid, min(status) as value, count(distinct status) as tops from person_v p where status is not null and not exists (select 1 from stamped s join person_v q on q.tid = s.hi and q.status is not null where s.lo = p.tid and s.strict) group by eid", "person_v", "stamped"))
def _(spark, d):
    return current_values(fixture(spark, d, "person_v"), fixture(spark, d, "stamped"), "status")


@query("time_stale_cells", with_fixtures("select distinct a.tid from person_v a join stamped s on s.lo = a.tid and s.strict join person_v b on b.tid = s.hi where a.status <> b.status", "person_v", "stamped"))
def _(spark, d):
    return stale_cells(fixture(spark, d, "person_v"), fixture(spark, d, "stamped"), "status")


@query("time_monotone", with_fixtures("select t.tid as lo, s.tid as hi from person_v t join person_v s on t.eid = s.eid and t.status = 'prospect' and s.status = 'active'", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v").select("tid", "eid", "status")
    return p.where("status = 'prospect'").select("eid", F.col("tid").alias("lo")).join(p.where("status = 'active'").select("eid", F.col("tid").alias("hi")), "eid").select("lo", "hi")


@query("time_comonotone", with_fixtures("select lo, hi, 'home' as attr from stamped s join person_v a on a.tid = s.lo join person_v b on b.tid = s.hi where a.home is not null and b.home is not null", "stamped", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v").where("home is not null").select("tid")
    return fixture(spark, d, "stamped").join(p.select(F.col("tid").alias("lo")), "lo").join(p.select(F.col("tid").alias("hi")), "hi").select("lo", "hi", F.lit("home").alias("attr"))


@query("time_correlated", with_fixtures("select t.tid as lo, s.tid as hi from store_v t join store_v s on t.eid = s.eid and t.location <> s.location and t.accu < s.accu", "store_v"))
def _(spark, d):
    s = fixture(spark, d, "store_v").select("tid", "eid", "location", "accu")
    return s.alias("t").join(s.alias("s"), F.expr("t.eid = s.eid and t.location <> s.location and t.accu < s.accu")).select(F.col("t.tid").alias("lo"), F.col("s.tid").alias("hi"))


@query("time_rank_model")
def _(spark, d):
    """Pairs of versions ranked by the creator-critic model, with F against the true order."""
    p = fixture(spark, d, "person_v")
    known = fixture(spark, d, "stamped").where("lo % 20 < 10")
    found = RankModel("status", ["accu_c"]).fit(p, known).predict_pairs(p).select("lo", "hi")
    rank = p.select("tid", "true_rank")
    told = found.join(rank.withColumnsRenamed({"tid": "lo", "true_rank": "a"}), "lo").join(rank.withColumnsRenamed({"tid": "hi", "true_rank": "b"}), "hi")
    return told.agg(F.count("*").alias("predicted"), F.count_if(F.expr("a < b")).alias("right"), F.round(F.count_if(F.expr("a < b")) / F.count("*"), 4).alias("precision"))


# imputation and graph -----------------------------------------------------------------------------------
@query("mi_logic", with_fixtures("select s.tid, 10 + n_nationkey as value from store_v s join nation on s.location = n_name where s.area_code is null", "store_v"))
def _(spark, d):
    n = fixture(spark, d, "nation").select(F.col("n_name").alias("location"), (10 + F.col("n_nationkey")).alias("value"))
    return fixture(spark, d, "store_v").where("area_code is null").join(n, "location").select("tid", "value")


@query("mi_extract", with_fixtures("select distinct t.tid, v.vlabel as value from store_v t join kg_edge e on e.src = 10000000 + t.eid and e.elabel = 'LOCATED_IN' join kg_vertex v on v.vid = e.dst where t.location is null", "store_v", "kg_edge", "kg_vertex"))
def _(spark, d):
    s = fixture(spark, d, "store_v").where("location is null").select("tid", (10_000_000 + F.col("eid")).alias("vid"))
    return ends(fixture(spark, d, "kg_edge"), fixture(spark, d, "kg_vertex"), s, ["LOCATED_IN"])


@query("mi_paths_score", with_fixtures("""with k as (select tid, cast(area_code as varchar) as v, 10000000 + eid as vid from store_v where area_code is not null),
 one as (select k.tid, k.v, e.dst, e.elabel as path from k join kg_edge e on e.src = k.vid), two as (select o.tid, o.v, e.dst, o.path || '/' || e.elabel as path from one o join kg_edge e on e.src = o.dst),
 w as (select * from one union all select * from two) select path, count(*) as walks, count(*) filter (vlabel = v) as agree, round(count(*) filter (vlabel = v) / count(*), 6) as score from w join kg_vertex on vid = dst group by path""", "store_v", "kg_edge", "kg_vertex"))
def _(spark, d):
    s = fixture(spark, d, "store_v")
    return learn_paths(s, "area_code", fixture(spark, d, "kg_edge"), fixture(spark, d, "kg_vertex"), s.select("tid", (10_000_000 + F.col("eid")).alias("vid")))


STRENGTH = """with k as (select * from person_v where region is not null), b as (select region as value, count(*) as n from k group by region),
 p1 as (select nation, region as value, count(*) as c from k where nation is not null group by 1, 2), p2 as (select phone_cc, region as value, count(*) as c from k where phone_cc is not null group by 1, 2),
 cand as (select p.tid, value from person_v p join p1 using (nation) union select p.tid, value from person_v p join p2 using (phone_cc)),
 s as (select cand.tid, cand.value, exp(ln(b.n + 1) + ln((coalesce(p1.c, 0) + 1.0) / (b.n + (select count(distinct nation) from person_v))) + ln((coalesce(p2.c, 0) + 1.0) / (b.n + (select count(distinct phone_cc) from person_v)))) as s
 from cand join b using (value) join person_v p using (tid) left join p1 on p1.nation = p.nation and p1.value = cand.value left join p2 on p2.phone_cc = p.phone_cc and p2.value = cand.value),
 st as (select tid, value, round(s / sum(s) over (partition by tid), 6) as strength from s)"""


def region_strengths(spark, d):
    return strengths(fixture(spark, d, "person_v").select("tid", "nation", "phone_cc", "region"), ["nation", "phone_cc"], "region")


@query("mi_strength", with_fixtures(STRENGTH + " select tid, value, round(strength, 4) as strength from st", "person_v"))
def _(spark, d):
    return region_strengths(spark, d).withColumn("strength", F.round("strength", 4))


@query("mi_predict", with_fixtures(STRENGTH + " select st.tid, value from (select tid, value, row_number() over (partition by tid order by strength desc, value) as r from st) st join person_v p using (tid) where r = 1 and p.region is null", "person_v"))
def _(spark, d):
    gaps = fixture(spark, d, "person_v").where("region is null").select("tid")
    return predict(region_strengths(spark, d)).join(gaps, "tid").select("tid", "value")


def predicted_nets(t):
    """(tid, value): the net of each row that has none."""
    return strongest(t, ["com", "tax_pct"], "net", rows=t.where("net is null"))


@query("phi_08")
def _(spark, d):
    """Null nets predicted from discount code and tax; rows, and how many predictions are exact."""
    t = stored(fixture(spark, d, "trans_v").select("tid", "com", "tax_pct", F.col("net_m").alias("net"), "true_net_m"))
    return predicted_nets(t).join(t.where("net is null"), "tid").agg(F.count("*").alias("filled"), F.count_if(F.expr("value = true_net_m")).alias("exact"))


@query("phi_11")
def _(spark, d):
    p = fixture(spark, d, "person_v")
    return RankModel("name", ["accu_c"], rounds=1).fit(p, fixture(spark, d, "stamped")).predict_pairs(p).select("lo", "hi")


@query("mi_priority", with_fixtures("""with lo as (select s.tid, n.n_name as value, 1 as p from store_v s join nation n on s.area_code = 10 + n.n_nationkey where s.location is null),
 gr as (select t.tid, min(v.vlabel) as value, 2 as p from store_v t join kg_edge e on e.src = 10000000 + t.eid and e.elabel = 'LOCATED_IN' join kg_vertex v on v.vid = e.dst where t.location is null group by t.tid),
 al as (select * from lo union all select * from gr) select tid, value, p from (select *, row_number() over (partition by tid order by p, value) as r from al) where r = 1""", "store_v", "kg_edge", "kg_vertex"))
def _(spark, d):
    s = fixture(spark, d, "store_v").where("location is null")
    n = fixture(spark, d, "nation").select(F.col("n_name").alias("value"), (10 + F.col("n_nationkey")).alias("area_code"))
    logic = s.join(n, "area_code").select("tid", "value", F.lit(1).alias("p"))
    found = ends(fixture(spark, d, "kg_edge"), fixture(spark, d, "kg_vertex"), s.select("tid", (10_000_000 + F.col("eid")).alias("vid")), ["LOCATED_IN"])
    both = logic.unionByName(found.select("tid", "value", F.lit(2).alias("p")))
    return both.groupBy("tid").agg(F.min(F.struct("p", "value")).alias("b")).select("tid", "b.value", "b.p")


@query("mi_cross_tuple", with_fixtures("select t.tid, min(s.home) as value from person_v t join person_v s on s.eid = t.spouse and s.status = t.status where t.home is null and s.home is not null group by t.tid", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v")
    s = p.where("home is not null").select(F.col("eid").alias("spouse"), "status", F.col("home").alias("h"))
    return p.where("home is null").join(s, ["spouse", "status"]).groupBy("tid").agg(F.min("h").alias("value"))


@query("mi_graph_keys", with_fixtures("select t.tid, e.dst as g_located_in from store_v t left join (select src, min(dst) as dst from kg_edge where elabel = 'LOCATED_IN' group by src) e on e.src = 10000000 + t.eid", "store_v", "kg_edge"))
def _(spark, d):
    e = fixture(spark, d, "kg_edge").where("elabel = 'LOCATED_IN'").groupBy("src").agg(F.min("dst").alias("g_located_in"))
    return fixture(spark, d, "store_v").withColumn("src", 10_000_000 + F.col("eid")).join(e, "src", "left").select("tid", "g_located_in")


@query("her_text", with_fixtures("""with a as (select tid, list_distinct(regexp_split_to_array(lower(location), '[ #]+')) as ta from store_v where location is not null), b as (select vid, list_distinct(regexp_split_to_array(lower(vlabel), '[ #]+')) as tb from kg_vertex where vkind = 'nation')
 select tid, vid, round(len(list_intersect(ta, tb)) / len(list_distinct(list_concat(ta, tb))), 6) as score from a, b where len(list_intersect(ta, tb)) > 0 and round(len(list_intersect(ta, tb)) / len(list_distinct(list_concat(ta, tb))), 6) >= 0.5""", "store_v", "kg_vertex"))
def _(spark, d):
    return her_text(fixture(spark, d, "store_v"), "location", fixture(spark, d, "kg_vertex").where("vkind = 'nation'"))


@query("her_simulation")
def _(spark, d):
    s, v = fixture(spark, d, "store_v"), fixture(spark, d, "kg_vertex")
    return her_simulation(s, "name", {"location": "LOCATED_IN"}, fixture(spark, d, "kg_edge"), v, targets=v.where("vkind = 'supplier'"))
