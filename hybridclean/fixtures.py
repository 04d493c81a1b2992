"""Test relations defined by one portable SQL text each, used by Spark and by the SQL oracles alike.

Errors are injected by key arithmetic; every injected column keeps its clean twin in a `true_` column.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .session import table

GIVEN = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()

TEXTS: dict[str, str] = {}
TEXTS["person_v"] = """
select c * 10 + k as tid, c as true_eid, case when c % 11 = 4 and k = 2 then c + 1000000 else c end as eid,
 case when c % 13 = 5 and k = 1 then replace(c_name, 'Customer', 'Custmoer') else c_name end as name, c_name as true_name,
 case when c % 17 = 3 and k = 1 then null when c % 19 = 7 and k = 1 then 'NATION_X' else n_name end as nation, n_name as true_nation,
 case when (c + k) % 23 = 6 then null when (c + k) % 29 = 8 then 'ATLANTIS' else r_name end as region, r_name as true_region,
 c_mktsegment as segment, case when (c + k) % 7 = 2 then null else 10 + c_nationkey end as phone_cc, 10 + c_nationkey as true_phone_cc,
 case when (c + 2 * k) % 27 = 4 then null when k <= c % 3 then 'prospect' else 'active' end as status,
 case when k <= c % 3 then 'prospect' else 'active' end as true_status,
 case when (c + k) % 21 = 6 then null else concat(cast(c % 97 + case when k <= c % 3 then 0 else 1 end + case when (c + 2 * k) % 31 = 9 then 500 else 0 end as varchar(20)), ' ', n_name, ' Road') end as home,
 concat(cast(c % 97 + case when k <= c % 3 then 0 else 1 end as varchar(20)), ' ', n_name, ' Road') as true_home,
 case when c % 2 = 0 then c + 1 else c - 1 end as spouse, coalesce(spent, 0) * (k + 1) as accu_c,
 case when (c + k) % 4 = 1 then null else 30 * k + c % 25 end as asof_day, k as true_rank
from (select c_custkey as c, c_name, c_nationkey, c_mktsegment from {customer}) p
cross join (select 0 as k union all select 1 as k union all select 2 as k) v
join {nation} n on p.c_nationkey = n.n_nationkey join {region} r on n.n_regionkey = r.r_regionkey
left join (select o_custkey, sum(cast(round(o_totalprice * 100) as bigint)) as spent from {orders} group by o_custkey) o on o.o_custkey = p.c
"""
TEXTS["store_v"] = """
select s * 10 + k as tid, s as eid, case when (s + k) % 9 = 4 then replace(s_name, 'Supplier', 'Suplier') else s_name end as name, s_name as true_name,
 case when s % 3 = 0 then 'direct' when s % 3 = 1 then 'outlet' else 'flagship' end as kind,
 case when (s + k) % 5 = 1 then null when (s + k) % 7 = 3 then m.n_name else n.n_name end as location, n.n_name as true_location,
 case when (s + 2 * k) % 4 = 2 then null else 10 + n.n_nationkey end as area_code, 10 + n.n_nationkey as true_area_code,
 (s % 50 + 1) * 1000 * (k + 1) as accu, k as true_rank
from (select s_suppkey as s, s_name, s_nationkey from {supplier}) p cross join (select 0 as k union all select 1 as k) v
join {nation} n on n.n_nationkey = p.s_nationkey join {nation} m on m.n_nationkey = (p.s_nationkey + 1) % 25
"""
TEXTS["trans_v"] = """
select tid, o_custkey as pid, l_suppkey as sid, l_partkey as true_item,
 concat('Item ', cast(l_partkey as varchar(20)), case when tid % 2 = 0 then ' (Discount Code ' else ' (Discount ID ' end, cast(l_partkey % 97 as varchar(20)), ')') as com,
 case when tid % 101 = 7 then 'Brand#99' when tid % 89 = 3 then null else p_brand end as mfg, p_brand as true_mfg,
 case when tid % 37 = 5 then null when tid % 41 = 6 then net * 10 else net end as net_m, net as true_net_m, tax_pct,
 case when tid % 53 = 11 then net * (100 + tax_pct) + 5000000 else net * (100 + tax_pct) end as gross_u, net * (100 + tax_pct) as true_gross_u,
 l_shipdate as ship, o_orderdate as odate
from (select l.l_orderkey * 1000 + row_number() over (partition by l.l_orderkey order by l.l_linenumber, l.l_partkey, l.l_suppkey, l.l_quantity, l.l_extendedprice, l.l_discount, l.l_tax, l.l_returnflag, l.l_linestatus, l.l_shipdate) as tid,
  l.l_suppkey, l.l_partkey, l.l_shipdate, o.o_custkey, o.o_orderdate, p.p_brand, cast(round(l.l_tax * 100) as bigint) as tax_pct,
  cast(l.l_quantity as bigint) * (9000 + l.l_partkey % 1000) * (100 - cast(round(l.l_discount * 100) as bigint)) as net
 from {lineitem} l join {orders} o on l.l_orderkey = o.o_orderkey join {part} p on p.p_partkey = l.l_partkey) x
"""
TEXTS["trans_dup"] = """
select tid, pid, pid as true_pid, sid, true_item, com, ship from {trans_v} union all
select tid + 500, pid + 1000000, pid, sid, true_item, case when com like '%Discount Code%' then replace(com, 'Discount Code', 'Discount ID') else replace(com, 'Discount ID', 'Discount Code') end, ship from {trans_v} where tid % 47 = 0
"""
TEXTS["kg_vertex"] = """
select cast(1000 + r_regionkey as bigint) as vid, r_name as vlabel, 'region' as vkind from {region} union all
select cast(2000 + n_nationkey as bigint), n_name, 'nation' from {nation} union all
select distinct cast(3000 + cast(replace(p_brand, 'Brand#', '') as int) as bigint), p_brand, 'brand' from {part} union all
select cast(4010 + n_nationkey as bigint), cast(10 + n_nationkey as varchar(20)), 'code' from {nation} union all
select 10000000 + s_suppkey, s_name, 'supplier' from {supplier} union all
select 20000000 + c_custkey, c_name, 'customer' from {customer} union all
select 30000000 + p_partkey, p_name, 'part' from {part}
"""
TEXTS["kg_edge"] = """
select 10000000 + s_suppkey as src, 'LOCATED_IN' as elabel, cast(2000 + s_nationkey as bigint) as dst from {supplier} where s_suppkey % 6 <> 5 union all
select 10000000 + s_suppkey, 'LOCATED_IN', cast(2000 + (s_nationkey + 1) % 25 as bigint) from {supplier} where s_suppkey % 40 = 7 union all
select 20000000 + c_custkey, 'LIVES_IN', cast(2000 + c_nationkey as bigint) from {customer} union all
select cast(2000 + n_nationkey as bigint), 'PART_OF', cast(1000 + n_regionkey as bigint) from {nation} union all
select cast(2000 + n_nationkey as bigint), 'HAS_CODE', cast(4010 + n_nationkey as bigint) from {nation} union all
select 30000000 + p_partkey, 'MADE_BY', cast(3000 + cast(replace(p_brand, 'Brand#', '') as int) as bigint) from {part}
"""
TEXTS["cell_time"] = """
select 'person_v' as rel, tid, 'status' as attr, asof_day as ts from {person_v} where asof_day is not null union all
select 'person_v', tid, 'home', asof_day from {person_v} where asof_day is not null union all
select 'person_v', tid, 'name', asof_day from {person_v} where asof_day is not null and true_eid % 2 = 0
"""
#: weak and strict pairs that stamps imply inside an entity; no reflexive pair
TEXTS["stamped"] = """
select a.tid as lo, b.tid as hi, a.ts < b.ts as strict from {cell_time} a join {person_v} p on a.tid = p.tid
 join {person_v} q on p.eid = q.eid join {cell_time} b on b.tid = q.tid and b.attr = 'status'
where a.attr = 'status' and a.tid <> b.tid and a.ts <= b.ts
"""
TEXTS["part_ext"] = """
select p_partkey + 500000 as tid, p_partkey as true_part, case when p_partkey % 3 = 0 then upper(p_name) when p_partkey % 3 = 1 then p_name else concat(p_name, ' ') end as name, p_type as cat, p_brand as brand,
 case when p_partkey % 29 = 3 then 1900 else 2000 + p_size % 24 end as year, 2000 + p_size % 24 as true_year from {part}
"""
TEXTS["user_ext"] = """
select concat('C-', cast(o_custkey as varchar(20))) as uid, o_custkey as true_cust, max(o_orderkey) as latest_order from {orders} group by o_custkey
"""


def needs(name: str) -> list[str]:
    return [n for n in [*GIVEN, *TEXTS] if "{" + n + "}" in TEXTS[name]]


def fixture(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The relation by name; a given table or one of TEXTS."""
    if name in GIVEN:
        return table(spark, sf_dir, name)
    return spark.sql(TEXTS[name], **{n: fixture(spark, sf_dir, n) for n in needs(name)})


def closure(names: list[str]) -> list[str]:
    """The derived relations that the names need, in an order that defines each before its use."""
    out: list[str] = []

    def add(n):
        if n in TEXTS and n not in out:
            for m in needs(n):
                add(m)
            out.append(n)

    for n in names:
        add(n)
    return out


def with_fixtures(body: str, *names: str, recursive: bool = False) -> str:
    """SQL for DuckDB: the body after common table expressions for the relations named (and what they need)."""
    ctes = [f"{n} as ({TEXTS[n].format(**{m: m for m in needs(n)}).strip()})" for n in closure(list(names))]
    joined = ",\n".join(ctes)
    body = body.strip()
    if body.lower().startswith("with "):
        head = body[5:]
        if head.lower().startswith("recursive "):
            return f"with recursive {joined}{',' if joined else ''}\n{head[10:]}"
        return f"with {joined}{',' if joined else ''}\n{head}"
    return f"with {joined}\n{body}" if joined else body
