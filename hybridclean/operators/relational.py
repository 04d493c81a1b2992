"""Relational operators as named queries: sources, filters, joins, aggregates, windows, sets, scalars."""

from __future__ import annotations

import os

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..catalog import query
from ..fixtures import fixture, with_fixtures
from ..session import shared_folder, table


def same_text(name: str, text: str, *names: str) -> None:
    """A query whose SQL both engines read alike; Catalyst plans it, tables are bound by name."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.sql(text, **{n: fixture(spark, sf_dir, n) for n in names})

    query(name, with_fixtures(text.format(**{n: n for n in names}), *names))(run)


def scratch(spark: SparkSession) -> str:
    """A new folder next to the checkpoints, which all executors share."""
    return f"{shared_folder(spark).rstrip('/')}/hybridclean_{os.urandom(6).hex()}"


def interval_join(events: DataFrame, minutes: int = 30, slot_minutes: int = 60) -> DataFrame:
    """Pairs of events of one user within some minutes: time slots as an equi-join key, each row sent to its slot and the next."""
    events = events.withColumn("ts", F.col("ts").cast("timestamp"))
    slot = F.floor(F.unix_timestamp("ts") / (slot_minutes * 60))
    a = events.select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta"), slot.alias("slot"))
    b = events.select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"), F.explode(F.array(slot, slot - 1, slot + 1)).alias("slot"))
    near = F.abs(F.unix_micros("ta") - F.unix_micros("tb")) <= minutes * 60 * 1_000_000
    return a.join(b, ["user_id", "slot"]).where(near & (F.col("a") < F.col("b"))).select("a", "b")


def range_join(points: DataFrame, ranges: DataFrame, at: str, low: str, high: str, width: float) -> DataFrame:
    """Points in [low, high]: ranges are filed under every bucket they touch, points under one, then an equi-join."""
    p = points.withColumn("__b", F.floor(F.col(at) / width))
    r = ranges.withColumn("__b", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return p.join(r, "__b").where(F.col(at).between(F.col(low), F.col(high))).drop("__b")


def as_of_join(left: DataFrame, right: DataFrame, key: str, lt: str, rt: str, value: str) -> DataFrame:
    """For each left row the value of the latest right row of its key at or before it: one union, one window."""
    kinds = [c for c in left.columns]
    u = left.select(*kinds, F.col(lt).alias("__t"), F.lit(1).alias("__k"), F.lit(None).cast(right.schema[value].dataType).alias(value)).unionByName(
        right.select(F.col(key), F.col(rt).alias("__t"), F.lit(0).alias("__k"), F.col(value)), allowMissingColumns=True
    )
    w = Window.partitionBy(key).orderBy("__t", "__k", value).rowsBetween(Window.unboundedPreceding, 0)
    return u.withColumn(value, F.last(value, ignorenulls=True).over(w)).where("__k = 1").drop("__t", "__k")


def salted_sum(df: DataFrame, key: str, value: str, salt: int = 16) -> DataFrame:
    """Sum by key in two steps, hot keys dealt over `salt` parts first."""
    part = df.withColumn("__s", F.pmod(F.xxhash64(*df.columns), F.lit(salt))).groupBy(key, "__s").agg(F.sum(value).alias("part"))
    return part.groupBy(key).agg(F.sum("part").alias("total"))


# ---------------------------------------------------------------------------------------------- sources


@query("op_scan_pruned", "select l_orderkey, l_quantity from lineitem where l_quantity > 45 and l_returnflag = 'R'")
def _(spark, d):
    return table(spark, d, "lineitem").where("l_quantity > 45 and l_returnflag = 'R'").select("l_orderkey", "l_quantity")


def round_trip(spark: SparkSession, df: DataFrame, kind: str) -> DataFrame:
    path = scratch(spark)
    df.write.format(kind).option("header", "true").save(path)
    return spark.read.format(kind).option("header", "true").schema(df.schema).load(path)


for kind in ("csv", "json", "orc", "parquet"):
    query(f"op_formats_{kind}", "select n_nationkey, n_name, n_regionkey from nation")(lambda spark, d, kind=kind: round_trip(spark, table(spark, d, "nation").select("n_nationkey", "n_name", "n_regionkey"), kind))


@query("op_formats_text", "select n_name as value from nation")
def _(spark, d):
    path = scratch(spark)
    table(spark, d, "nation").select(F.col("n_name").alias("value")).write.text(path)
    return spark.read.text(path)


@query("op_partitioned_write", "select l_returnflag, count(*) as n from lineitem where l_returnflag <> 'A' group by l_returnflag")
def _(spark, d):
    path = scratch(spark)
    table(spark, d, "lineitem").select("l_orderkey", "l_returnflag").write.partitionBy("l_returnflag").parquet(path)
    return spark.read.parquet(path).where("l_returnflag <> 'A'").groupBy("l_returnflag").agg(F.count("*").alias("n"))


@query("op_bucketed", "select o_custkey, count(*) as n from orders group by o_custkey")
def _(spark, d):
    name = f"bucketed_{os.urandom(4).hex()}"
    table(spark, d, "orders").select("o_custkey", "o_orderkey").write.bucketBy(8, "o_custkey").option("path", scratch(spark)).saveAsTable(name)
    return spark.table(name).groupBy("o_custkey").agg(F.count("*").alias("n"))


# ---------------------------------------------------------------------------------------------- joins


@query("op_join_cross", "select n_name, r_name from nation cross join region")
def _(spark, d):
    return table(spark, d, "nation").select("n_name").crossJoin(F.broadcast(table(spark, d, "region").select("r_name")))


@query("op_join_range", "select p_partkey, s.lo from part join (select n_nationkey * 2 as lo, n_nationkey * 2 + 3 as hi from nation) s on p_size between s.lo and s.hi")
def _(spark, d):
    spans = table(spark, d, "nation").selectExpr("n_nationkey * 2 as lo", "n_nationkey * 2 + 3 as hi")
    return range_join(table(spark, d, "part").select("p_partkey", "p_size"), spans, "p_size", "lo", "hi", 5).select("p_partkey", "lo")


@query("op_join_interval", "select x.event_id as a, y.event_id as b from events x join events y on x.user_id = y.user_id and x.event_id < y.event_id and abs(epoch_us(x.ts) - epoch_us(y.ts)) <= 1800000000")
def _(spark, d):
    return interval_join(table(spark, d, "events").select("user_id", "event_id", "ts"))


@query("op_join_asof", "select e.event_id, (select max(v.event_id) from events v where v.user_id = e.user_id and v.event_type = 'view' and v.event_id <= e.event_id) as last_view from events e where e.event_type = 'purchase'")
def _(spark, d):
    e = table(spark, d, "events")
    views = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("at"), F.col("event_id").alias("last_view"))
    return as_of_join(e.where("event_type = 'purchase'").select("user_id", "event_id"), views, "user_id", "event_id", "at", "last_view").select("event_id", "last_view")


@query("op_join_lateral", "select c_custkey, o_orderkey from (select c_custkey, o_orderkey, row_number() over (partition by c_custkey order by o_totalprice desc, o_orderkey) as rn from customer join orders on o_custkey = c_custkey) where rn <= 2")
def _(spark, d):
    c, o = table(spark, d, "customer"), table(spark, d, "orders")
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    top = o.withColumn("rn", F.row_number().over(w)).where("rn <= 2")
    return c.join(top, c.c_custkey == top.o_custkey).select("c_custkey", "o_orderkey")


for hint in ("broadcast", "merge", "shuffle_hash", "shuffle_replicate_nl"):
    query(f"op_join_hint_{hint}", "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by n_name")(
        lambda spark, d, hint=hint: table(spark, d, "customer").join(table(spark, d, "nation").hint(hint), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))
    )

for kind, sql in (("inner", "join"), ("left", "left join"), ("right", "right join"), ("full", "full join")):
    query(f"op_join_{kind}", f"select c_custkey, o_orderkey from customer {sql} orders on c_custkey = o_custkey and o_orderstatus = 'P' and o_totalprice > 200000")(
        lambda spark, d, kind=kind: table(spark, d, "customer").join(table(spark, d, "orders"), F.expr("c_custkey = o_custkey and o_orderstatus = 'P' and o_totalprice > 200000"), kind).select("c_custkey", "o_orderkey")
    )
for kind, sql in (("semi", "exists"), ("anti", "not exists")):
    query(f"op_join_{kind}", f"select c_custkey from customer where {sql} (select 1 from orders where o_custkey = c_custkey and o_orderstatus = 'F')")(
        lambda spark, d, kind=kind: table(spark, d, "customer").join(table(spark, d, "orders").where("o_orderstatus = 'F'"), F.col("c_custkey") == F.col("o_custkey"), f"left_{kind}").select("c_custkey")
    )


@query("op_salted_agg", "select l_returnflag, sum(cast(l_quantity as bigint)) as total from lineitem group by l_returnflag")
def _(spark, d):
    rows = table(spark, d, "lineitem").select("l_returnflag", "l_orderkey", F.col("l_quantity").cast("bigint").alias("q"))
    return salted_sum(rows, "l_returnflag", "q")


# one text for both engines ------------------------------------------------------------------------------
same_text("op_project_expr", "select l_orderkey, l_linenumber + 1 as next_line, l_quantity * 2 as twice from {lineitem}", "lineitem")
same_text("op_case", "select p_partkey, case when p_size < 10 then 'small' when p_size < 30 then 'middle' else 'large' end as class from {part}", "part")
same_text("op_cast", "select p_partkey, cast(p_size as bigint) as size_long, cast(p_partkey as varchar(20)) as key_text from {part}", "part")
same_text("op_filter_cmp", "select p_partkey from {part} where p_size >= 25 and p_brand <> 'Brand#11'", "part")
same_text("op_filter_in", "select c_custkey from {customer} where c_mktsegment in ('BUILDING', 'MACHINERY')", "customer")
same_text("op_filter_between", "select p_partkey from {part} where p_size between 5 and 9", "part")
same_text("op_filter_like", "select c_custkey, c_name from {customer} where c_name like '%7'", "customer")
same_text("op_filter_null", "select tid from {person_v} where region is null and nation is not null", "person_v")
same_text("op_null_safe", "select a.tid as a, b.tid as b from {person_v} a join {person_v} b on a.eid = b.eid and a.tid < b.tid and a.region is not distinct from b.region", "person_v")
same_text("op_exists", "select o_orderkey from {orders} where exists (select 1 from {lineitem} where l_orderkey = o_orderkey and l_returnflag = 'R')", "orders", "lineitem")
same_text("op_scalar_sub", "select p_partkey from {part} where p_size > (select avg(p_size) from {part})", "part")
same_text("op_in_sub", "select c_custkey from {customer} where c_nationkey in (select n_nationkey from {nation} where n_regionkey = 2)", "customer", "nation")
same_text("op_join_theta", "select a.n_name as a, b.n_name as b from {nation} a join {nation} b on a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey", "nation")
same_text("op_join_self", "select a.tid as a, b.tid as b from {person_v} a join {person_v} b on a.eid = b.eid and a.tid < b.tid and a.region <> b.region", "person_v")
same_text("op_join_multi", "select r_name, count(*) as n from {lineitem} join {orders} on l_orderkey = o_orderkey join {customer} on o_custkey = c_custkey join {nation} on c_nationkey = n_nationkey join {region} on n_regionkey = r_regionkey group by r_name", "lineitem", "orders", "customer", "nation", "region")
same_text("op_agg_basic", "select l_returnflag, l_linestatus, count(*) as n, sum(cast(l_quantity as bigint)) as q, min(l_orderkey) as lo, max(l_orderkey) as hi from {lineitem} group by l_returnflag, l_linestatus", "lineitem")
same_text("op_agg_distinct", "select l_returnflag, count(distinct l_suppkey) as suppliers, count(distinct l_partkey) as parts from {lineitem} group by l_returnflag", "lineitem")
same_text("op_agg_filter", "select l_suppkey, count(*) filter (where l_returnflag = 'R') as returned, count(*) as n from {lineitem} group by l_suppkey", "lineitem")
same_text("op_agg_stats", "select p_brand, round(stddev_samp(p_size), 6) as sd, round(corr(p_size, p_retailprice), 6) as r, round(covar_samp(p_size, p_retailprice), 4) as cov, round(regr_slope(p_retailprice, p_size), 6) as slope from {part} group by p_brand", "part")
same_text("op_agg_maxby", "select o_custkey, max_by(o_orderkey, o_orderkey) as last_order, min_by(o_orderkey, o_orderkey) as first_order from {orders} group by o_custkey", "orders")
same_text("op_agg_rollup", "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by rollup (l_returnflag, l_linestatus)", "lineitem")
same_text("op_agg_cube", "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by cube (l_returnflag, l_linestatus)", "lineitem")
same_text("op_grouping_sets", "select l_returnflag, l_linestatus, count(*) as n from {lineitem} group by grouping sets ((l_returnflag), (l_linestatus), ())", "lineitem")
same_text("op_win_rank", "select o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as rn, rank() over (partition by o_custkey order by o_orderstatus) as rk, dense_rank() over (partition by o_custkey order by o_orderstatus) as dr from {orders}", "orders")
same_text("op_win_share", "select o_orderkey, round(percent_rank() over (partition by o_custkey order by o_orderkey), 9) as pr, round(cume_dist() over (partition by o_custkey order by o_orderkey), 9) as cd from {orders}", "orders")
same_text("op_win_lag", "select event_id, lag(event_id) over (partition by user_id order by event_id) as prev, lead(event_id) over (partition by user_id order by event_id) as nxt from {events}", "events")
same_text("op_win_ntile", "select o_orderkey, ntile(4) over (partition by o_orderstatus order by o_orderkey) as quarter from {orders}", "orders")
same_text("op_win_first_last", "select event_id, first_value(event_type) over (partition by user_id order by event_id) as first_type, last_value(event_type) over (partition by user_id order by event_id rows between unbounded preceding and unbounded following) as last_type, nth_value(event_id, 2) over (partition by user_id order by event_id rows between unbounded preceding and unbounded following) as second from {events}", "events")
same_text("op_win_frame_rows", "select event_id, sum(event_id) over (partition by user_id order by event_id rows between 2 preceding and current row) as moving from {events}", "events")
same_text("op_win_frame_range", "select o_orderkey, count(*) over (partition by o_custkey order by o_orderkey range between 1000 preceding and current row) as near from {orders}", "orders")
same_text("op_sort", "select o_orderkey, o_custkey from {orders} order by o_totalprice desc, o_orderkey", "orders")
same_text("op_limit_offset", "select o_orderkey from {orders} order by o_orderkey limit 20 offset 35", "orders")
same_text("op_topk", "select o_orderkey, o_totalprice from {orders} order by o_totalprice desc, o_orderkey limit 10", "orders")
same_text("op_topk_group", "select * from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as rn from {orders}) x where rn <= 3", "orders")
same_text("op_union", "select c_nationkey as k from {customer} union select s_nationkey from {supplier}", "customer", "supplier")
same_text("op_union_all", "select c_nationkey as k from {customer} union all select s_nationkey from {supplier}", "customer", "supplier")
same_text("op_intersect", "select c_nationkey as k from {customer} intersect select s_nationkey from {supplier}", "customer", "supplier")
same_text("op_intersect_all", "select c_nationkey as k from {customer} intersect all select s_nationkey from {supplier}", "customer", "supplier")
same_text("op_except", "select c_custkey as k from {customer} except select o_custkey from {orders}", "customer", "orders")
same_text("op_except_all", "select c_nationkey as k from {customer} except all select s_nationkey from {supplier}", "customer", "supplier")
same_text("op_distinct", "select distinct event_type, user_id from {events}", "events")
same_text("op_str_case", "select c_custkey, lower(c_name) as a, upper(c_name) as b, trim(concat(' ', c_name, ' ')) as c, lpad(cast(c_custkey as varchar(20)), 8, '0') as d, reverse(c_name) as e, length(c_name) as n from {customer}", "customer")
same_text("op_str_parts", "select c_custkey, substr(c_name, 3, 4) as a, replace(c_name, 'Customer', 'C') as b, translate(c_name, 'abc', 'xyz') as c, left(c_name, 3) as d, right(c_name, 3) as e, concat_ws('-', c_name, c_mktsegment) as f from {customer}", "customer")
same_text("op_str_regex", "select p_partkey, regexp_extract(p_brand, '([0-9]+)', 1) as digits, regexp_replace(p_name, '^[a-z]', '_') as masked from {part}", "part")
same_text("op_str_distance", "select a.n_name as a, b.n_name as b, levenshtein(a.n_name, b.n_name) as d from {nation} a join {nation} b on a.n_nationkey < b.n_nationkey", "nation")
same_text("op_date_parts", "select o_orderkey, year(o_orderdate) as y, month(o_orderdate) as m, cast(date_trunc('month', o_orderdate) as date) as first_day, quarter(o_orderdate) as q from {orders}", "orders")
same_text("op_math", "select p_partkey, cast(floor(p_retailprice) as bigint) as f, cast(ceil(p_retailprice) as bigint) as c, round(sqrt(p_size), 9) as s, round(ln(p_size + 1), 9) as l, power(2, p_size % 10) as p, abs(p_size - 25) as a, cast(sign(p_size - 25) as int) as g, p_size % 7 as m from {part}", "part")
same_text("op_hash_md5", "select c_custkey, md5(c_name) as h from {customer}", "customer")


@query("op_date_diff", "select l_orderkey, l_linenumber, l_partkey, date_diff('day', cast(o_orderdate as date), cast(l_shipdate as date)) as days, cast(cast(o_orderdate as date) + interval 1 month as date) as later from lineitem join orders on l_orderkey = o_orderkey where l_linenumber = 1")
def _(spark, d):
    j = table(spark, d, "lineitem").where("l_linenumber = 1").join(table(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.select("l_orderkey", "l_linenumber", "l_partkey", F.date_diff(F.to_date("l_shipdate"), F.to_date("o_orderdate")).cast("bigint").alias("days"), F.add_months(F.to_date("o_orderdate"), 1).alias("later"))


@query("op_agg_mode", "select p_brand, p_type as m from (select p_brand, p_type, row_number() over (partition by p_brand order by count(*) desc, p_type) as rn from part group by p_brand, p_type) where rn = 1")
def _(spark, d):
    return table(spark, d, "part").groupBy("p_brand").agg(F.mode("p_type", True).alias("m"))


@query("op_agg_collect", "select p_brand, array_to_string(list_sort(list_distinct(list(p_type))), ',') as types from part group by p_brand")
def _(spark, d):
    return table(spark, d, "part").groupBy("p_brand").agg(F.concat_ws(",", F.sort_array(F.collect_set("p_type"))).alias("types"))


@query("op_pivot", "select o_custkey, count(*) filter (o_orderstatus = 'F') as \"F\", count(*) filter (o_orderstatus = 'O') as \"O\", count(*) filter (o_orderstatus = 'P') as \"P\" from orders group by o_custkey")
def _(spark, d):
    return table(spark, d, "orders").groupBy("o_custkey").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count("o_orderkey")).na.fill(0)


@query("op_unpivot", with_fixtures("select tid, 'nation' as attr, nation as value from person_v union all select tid, 'region', region from person_v", "person_v"))
def _(spark, d):
    return fixture(spark, d, "person_v").unpivot("tid", ["nation", "region"], "attr", "value")


@query("op_percentile", "select l_returnflag, quantile_cont(l_quantity, 0.5) as median from lineitem group by l_returnflag")
def _(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("median"))


@query("op_percentile_approx")
def _(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.percentile_approx("l_quantity", 0.9, 10000).alias("p90"))


@query("op_approx_distinct")
def _(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", F.lit(12))).alias("sketched"))


@query("op_union_by_name", "select c_custkey as k, c_name as name, null as s_acctbal from customer union all select s_suppkey, s_name, s_acctbal from supplier")
def _(spark, d):
    a = table(spark, d, "customer").select(F.col("c_custkey").alias("k"), F.col("c_name").alias("name"))
    return a.unionByName(table(spark, d, "supplier").select(F.col("s_suppkey").alias("k"), F.col("s_name").alias("name"), "s_acctbal"), allowMissingColumns=True)


@query("op_arr", "select vec_id, len(embedding) as n, round(list_sum(list_transform(embedding, lambda x: cast(x as double) * x)), 4) as norm, len(list_filter(embedding, lambda x: x > 0)) as positive from embeddings")
def _(spark, d):
    sq = F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return table(spark, d, "embeddings").select("vec_id", F.size("embedding").cast("bigint").alias("n"), F.round(sq, 4).alias("norm"), F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("positive"))


@query("op_arr_explode", "select vec_id, i - 1 as pos, embedding[i] as x from (select vec_id, embedding, unnest(range(1, len(embedding) + 1)) as i from embeddings)")
def _(spark, d):
    return table(spark, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "x")).withColumn("pos", F.col("pos").cast("bigint"))


@query("op_arr_sets", "select doc_id, len(list_distinct(string_split(text, ' '))) as kinds, len(list_intersect(list_distinct(string_split(text, ' ')), ['the', 'of', 'and', 'que', 'der'])) as common from documents")
def _(spark, d):
    w = F.split("text", " ")
    return table(spark, d, "documents").select("doc_id", F.size(F.array_distinct(w)).cast("bigint").alias("kinds"), F.size(F.array_intersect(w, F.array(*map(F.lit, ("the", "of", "and", "que", "der"))))).cast("bigint").alias("common"))


@query("op_map", "select o_orderkey, o_orderstatus as v, 2 as n from orders")
def _(spark, d):
    m = F.create_map(F.lit("status"), F.col("o_orderstatus"), F.lit("priority"), F.col("o_orderpriority"))
    return table(spark, d, "orders").select("o_orderkey", F.element_at(m, "status").alias("v"), F.size(F.map_keys(m)).alias("n"))


@query("op_json", "select event_id, json_extract_string(props, '$.k') as k from events")
def _(spark, d):
    return table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("op_json_variant", "select event_id, json_extract_string(props, '$.k') as k from events")
def _(spark, d):
    return table(spark, d, "events").select("event_id", F.try_variant_get(F.parse_json("props"), "$.k", "string").alias("k"))


@query("op_hash_engine")
def _(spark, d):
    return table(spark, d, "customer").select("c_custkey", F.xxhash64("c_name").alias("xx"), F.crc32("c_name").alias("crc"))


@query("op_recursive", "with recursive up as (select n_nationkey as start, 2000 + n_nationkey as place, 0 as steps from nation union all select up.start, 1000 + n.n_regionkey, steps + 1 from up join nation n on up.place = 2000 + n.n_nationkey) select start, place, steps from up")
def _(spark, d):
    text = """with recursive up as (select n_nationkey as start, 2000 + n_nationkey as place, 0 as steps from {nation}
      union all select up.start, 1000 + n.n_regionkey, steps + 1 from up join {nation} n on up.place = 2000 + n.n_nationkey) select start, place, steps from up"""
    return spark.sql(text, nation=table(spark, d, "nation"))


# ------------------------------------------------------------------------------------------ user functions


@query("op_udf_pandas", "select doc_id, length(text) as n from documents")
def _(spark, d):
    @F.pandas_udf("bigint")
    def size(s):
        return s.str.len()

    return table(spark, d, "documents").select("doc_id", size("text").alias("n"))


@query("op_udf_arrow", "select doc_id, length(text) as n from documents")
def _(spark, d):
    import pyarrow.compute as pc

    @F.arrow_udf("bigint")
    def size(s):
        return pc.utf8_length(s).cast("int64")

    return table(spark, d, "documents").select("doc_id", size("text").alias("n"))


@query("op_udaf", "select l_returnflag, max(l_orderkey) as m from lineitem group by l_returnflag")
def _(spark, d):
    greatest = F.pandas_udf(lambda x: int(x.max()), "bigint", F.PandasUDFType.GROUPED_AGG)
    top = table(spark, d, "lineitem").groupBy("l_returnflag", "l_suppkey").agg(F.max("l_orderkey").alias("m"))
    return top.groupBy("l_returnflag").agg(greatest("m").alias("m"))


@query("op_udtf", "select n_name, unnest(string_split(n_name, ' ')) as token from nation")
def _(spark, d):
    @F.udtf(returnType="token string")
    class Tokens:
        def eval(self, s: str):
            for t in s.split(" "):
                yield (t,)

    spark.udtf.register("hybridclean_tokens", Tokens)
    return spark.sql("select n_name, token from {n}, lateral hybridclean_tokens(n_name)", n=table(spark, d, "nation"))


@query("op_group_map", "select o_custkey, cast(count(*) as bigint) as n, max(o_orderkey) as m from orders group by o_custkey")
def _(spark, d):
    import pyarrow as pa
    import pyarrow.compute as pc

    def summary(key, t):
        return pa.table({"o_custkey": [key[0].as_py()], "n": [t.num_rows], "m": [pc.max(t["o_orderkey"]).as_py()]})

    return table(spark, d, "orders").select("o_custkey", "o_orderkey").groupBy("o_custkey").applyInArrow(summary, "o_custkey bigint, n bigint, m bigint")


@query("op_cogroup", "select c_nationkey as k, count(*) as customers, (select count(*) from supplier where s_nationkey = c_nationkey) as suppliers from customer group by c_nationkey")
def _(spark, d):
    import pandas as pd

    def both(key, a, b):
        return pd.DataFrame({"k": [key[0]], "customers": [len(a)], "suppliers": [len(b)]}) if len(a) else pd.DataFrame({"k": [], "customers": [], "suppliers": []})

    a = table(spark, d, "customer").select("c_nationkey", "c_custkey").groupBy("c_nationkey")
    b = table(spark, d, "supplier").select("s_nationkey", "s_suppkey").groupBy("s_nationkey")
    return a.cogroup(b).applyInPandas(both, "k int, customers bigint, suppliers bigint")
