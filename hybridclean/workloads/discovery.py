"""Discovery, storage, quality, measures and baselines as named queries."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import functions as F

from ..catalog import query
from ..discover import AnytimeMiner, Config, Counts, bootstrap, constant_rules, discover, discover_groups, discover_polynomial, discover_sampled, diversify, evidence, incremental_counts, predicate_space
from ..fixtures import fixture, with_fixtures

ATTRS = ["nation", "region", "segment", "status"]
BITS = " + ".join(f"case when coalesce(t.{a} = s.{a}, false) then {1 << i} else 0 end" for i, a in enumerate(ATTRS))
EVIDENCE_BODY = f"select cast({BITS} as bigint) as mask, count(*) as n from person_v t join person_v s on t.tid <> s.tid group by 1"
EVIDENCE = with_fixtures(EVIDENCE_BODY, "person_v")


@query("disc_evidence_masks", EVIDENCE)
def _(spark, d):
    p = fixture(spark, d, "person_v")
    return evidence(p, predicate_space(p, ATTRS))


def lattice_sql(least: float, longest: int = 3) -> str:
    """All minimal rules from the mask counts, one line for each body and head."""
    lines = []
    for h, head in enumerate(ATTRS):
        for size in range(1, longest + 1):
            for body in combinations([i for i in range(len(ATTRS)) if i != h], size):
                bits = sum(1 << i for i in body)
                name = "_".join([*(ATTRS[i] for i in body), "gives", head])
                lines.append(f"select '{name}' as rule, {bits} as body, {h} as head, sum(n) filter ((mask & {bits | 1 << h}) = {bits | 1 << h}) as agree, sum(n) filter ((mask & {bits}) = {bits}) as premise from m")
    return with_fixtures(f"with m as ({EVIDENCE_BODY}), t as (select sum(n) as total from m), r as ({' union all '.join(lines)}), good as (select rule, body, head, agree / total as support, agree / premise as confidence from r, t where agree > 0 and agree / total >= 1e-8 and agree / premise >= {least}) select rule, support, confidence from good g where not exists (select 1 from good o where o.head = g.head and o.body <> g.body and (o.body & g.body) = o.body)", "person_v")


@query("disc_rules_full", lattice_sql(0.8))
def _(spark, d):
    p = fixture(spark, d, "person_v")
    found = discover(p, "person_v", predicate_space(p, ATTRS), Config(confidence=0.8))
    return spark.createDataFrame([(m.rule.name, m.support, m.confidence) for m in found], "rule string, support double, confidence double")


def ratio(rel: str, body: str, head: str) -> str:
    return f"select '{body}_gives_{head}' as rule, round(count(*) filter (t.{head} = s.{head}) / count(*), 6) as confidence from {rel} t join {rel} s on t.{body} = s.{body} and t.tid <> s.tid where t.{head} is not null and s.{head} is not null"


PAIRS = [(a, b) for a in ATTRS for b in ATTRS if a != b]


@query("disc_rules_groups", with_fixtures("select * from (" + " union all ".join(ratio("person_v", a, b) for a, b in PAIRS) + ") x where confidence >= 0.8", "person_v"))
def _(spark, d):
    found = discover_groups(fixture(spark, d, "person_v"), "person_v", ATTRS, Config(confidence=0.8, longest=1))
    return spark.createDataFrame([(m.rule.name, round(m.confidence, 6)) for m in found], "rule string, confidence double")


@query("disc_rules_topk", f"select cast(row_number() over (order by 0.3 * (1 + log10(greatest(support, 1e-8)) / 8) + 0.5 * confidence + 0.1 desc, rule) - 1 as integer) as place, rule, support, confidence from ({lattice_sql(0.5)}) l order by place limit 3")
def _(spark, d):
    p = fixture(spark, d, "person_v")
    space = predicate_space(p, ATTRS)
    rows = [(r.mask, r.n) for r in evidence(p, space).collect()]
    found = AnytimeMiner(Counts(rows, sum(n for _, n in rows)), "person_v", space, Config(confidence=0.5)).next_batch(3)
    return spark.createDataFrame([(i, m.rule.name, m.support, m.confidence) for i, m in enumerate(found)], "place int, rule string, support double, confidence double")


@query("disc_rules_sampled")
def _(spark, d):
    p = fixture(spark, d, "person_v")
    found = discover_sampled(p, "person_v", predicate_space(p, ATTRS), Config(confidence=0.8, longest=1), ratio=0.1)
    return spark.createDataFrame([(m.rule.name, m.support, m.confidence) for m in found], "rule string, support double, confidence double")


COVER = "select 'region' as rule, tid from person_v where region is null union all select 'status', tid from person_v where status is null union all select 'phone', tid from person_v where phone_cc is null"


@query("disc_diverse", with_fixtures(f"""with c as ({COVER}), a as (select rule, count(distinct tid) as gain from c group by rule order by gain desc, rule limit 1),
 b as (select rule, count(distinct tid) as gain from c where tid not in (select tid from c where rule = (select rule from a)) group by rule order by gain desc, rule limit 1)
 select 1 as place, rule, gain from a union all select 2, rule, gain from b""", "person_v"))
def _(spark, d):
    return diversify(spark.sql(COVER.replace("person_v", "{person_v}"), person_v=fixture(spark, d, "person_v")), 2)


@query("disc_cover", with_fixtures(f"select rule, count(*) as n from ({COVER}) x group by rule", "person_v"))
def _(spark, d):
    return spark.sql(COVER.replace("person_v", "{person_v}"), person_v=fixture(spark, d, "person_v")).groupBy("rule").agg(F.count("*").alias("n"))


@query("disc_incremental_stats", with_fixtures("select nation, region, count(*) as n from person_v where nation is not null and region is not null group by nation, region", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v").where("nation is not null and region is not null")
    state = p.where("tid % 13 <> 0").groupBy("nation", "region").agg(F.count("*").alias("n"))
    return incremental_counts(state, p.where("tid % 13 = 0"), ["nation"], "region")


@query("disc_polynomial")
def _(spark, d):
    p = fixture(spark, d, "part").select((F.col("p_partkey") % 1000).alias("k"), "p_size", "p_retailprice")
    names, weights, worst = discover_polynomial(p, "p_retailprice", ["k", "p_size"], degree=1, keep=2)
    return spark.createDataFrame([(",".join(names), [float(w) for w in weights], float(worst))], "terms string, weights array<double>, worst double")


@query("disc_match_attributes", "select 'l_orderkey' as a, 'o_orderkey' as b, round(count(*) filter (o is not null) / count(*), 6) as contained from (select distinct l_orderkey from lineitem) l left join (select distinct o_orderkey as o from orders) r on l_orderkey = o union all select 'o_custkey', 'c_custkey', round(count(*) filter (o is not null) / count(*), 6) from (select distinct o_custkey from orders) l left join (select distinct c_custkey as o from customer) r on o_custkey = o")
def _(spark, d):
    def contained(ta, a, tb, b):
        left, right = fixture(spark, d, ta).select(F.col(a).alias("v")).distinct(), fixture(spark, d, tb).select(F.col(b).alias("v"), F.lit(1).alias("hit")).distinct()
        return left.join(right, "v", "left").agg(F.lit(a).alias("a"), F.lit(b).alias("b"), F.round(F.count("hit") / F.count("*"), 6).alias("contained"))

    return contained("lineitem", "l_orderkey", "orders", "o_orderkey").unionByName(contained("orders", "o_custkey", "customer", "c_custkey"))


@query("disc_truth_applied", with_fixtures("select tid, case when tid % 11 = 0 then true_region else region end as region from person_v", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v")
    truth = p.where("tid % 11 = 0").select("tid", F.col("true_region").alias("r"))
    return p.join(truth, "tid", "left").select("tid", F.coalesce("r", "region").alias("region"))


# storage and quality ------------------------------------------------------------------------------------
@query("store_encode", "select p_partkey, dense_rank() over (order by p_brand) as code from part")
def _(spark, d):
    from pyspark.sql import Window

    codes = fixture(spark, d, "part").select("p_brand").distinct().withColumn("code", F.row_number().over(Window.orderBy("p_brand")).cast("bigint"))
    return fixture(spark, d, "part").join(codes, "p_brand").select("p_partkey", "code")


@query("store_profile", with_fixtures("select 'region' as attr, count(*) as n, count(*) - count(region) as nulls, count(distinct region) as kinds, min(region) as lo, max(region) as hi from person_v union all select 'status', count(*), count(*) - count(status), count(distinct status), min(status), max(status) from person_v", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v")
    one = p.agg(*(f(c) for c in ("region", "status") for f in (lambda c: F.count("*").alias(f"{c}_n"), lambda c: (F.count("*") - F.count(c)).alias(f"{c}_nulls"), lambda c: F.count_distinct(c).alias(f"{c}_kinds"), lambda c: F.min(c).alias(f"{c}_lo"), lambda c: F.max(c).alias(f"{c}_hi"))))
    return one.select(F.explode(F.array(*(F.struct(F.lit(c).alias("attr"), *(F.col(f"{c}_{k}").alias(k) for k in ("n", "nulls", "kinds", "lo", "hi"))) for c in ("region", "status")))).alias("r")).select("r.*")


@query("store_etl", "select p_partkey, upper(trim(regexp_replace(p_name, '[^a-z]+', ' ', 'g'))) as name from part")
def _(spark, d):
    return fixture(spark, d, "part").select("p_partkey", F.upper(F.trim(F.regexp_replace("p_name", "[^a-z]+", " "))).alias("name"))


DIMENSIONS = """select 'completeness' as dimension, round(avg(case when region is not null then 1.0 else 0.0 end), 6) as score from person_v
 union all select 'uniqueness', round(count(distinct tid) * 1.0 / count(*), 6) from person_v
 union all select 'range', round(avg(case when phone_cc between 10 and 34 then 1.0 else 0.0 end), 6) from person_v
 union all select 'pattern', round(avg(case when name like 'Customer#%' then 1.0 else 0.0 end), 6) from person_v
 union all select 'reference', round(avg(case when nation in (select n_name from {nation}) then 1.0 else 0.0 end), 6) from person_v
 union all select 'freshness', round(avg(case when asof_day >= 30 then 1.0 else 0.0 end), 6) from person_v"""


@query("quality_dimensions", with_fixtures(DIMENSIONS.format(nation="nation"), "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v").join(fixture(spark, d, "nation").select(F.col("n_name").alias("nation"), F.lit(True).alias("known")), "nation", "left")

    def share(c):
        return F.round(F.avg(F.when(F.expr(c), 1.0).otherwise(0.0)), 6)

    names = {"completeness": share("region is not null"), "uniqueness": F.round(F.count_distinct("tid") * 1.0 / F.count("*"), 6), "range": share("phone_cc between 10 and 34"), "pattern": share("name like 'Customer#%'"), "reference": share("known"), "freshness": share("asof_day >= 30")}
    one = p.agg(*(c.alias(k) for k, c in names.items()))
    return one.unpivot([], list(names), "dimension", "score")


# measures -----------------------------------------------------------------------------------------------
@query("meas_prf_cells", with_fixtures("""select found, wrong, hit, round(hit / found, 6) as precision, round(hit / wrong, 6) as recall, round(2.0 * hit / (found + wrong), 6) as f1 from (
 select count(*) filter (bad) as found, count(*) filter (region <> true_region) as wrong, count(*) filter (bad and region <> true_region) as hit from (
 select region, true_region, coalesce(region is not null and min(region) over (partition by nation) <> max(region) over (partition by nation) and nation is not null, false) as bad from person_v) x) y""", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v")
    g = p.groupBy("nation").agg(F.min("region").alias("a"), F.max("region").alias("b")).where("a <> b")
    found = p.where("region is not null").join(g, "nation").select("tid", F.lit(1).alias("f"))
    both = p.where("region <> true_region").select("tid", F.lit(1).alias("w")).join(found, "tid", "full")
    n = both.agg(F.count("f").alias("found"), F.count("w").alias("wrong"), F.count(F.expr("f * w")).alias("hit"))
    return n.select("*", F.round(F.col("hit") / F.col("found"), 6).alias("precision"), F.round(F.col("hit") / F.col("wrong"), 6).alias("recall"), F.round(2.0 * F.col("hit") / (F.col("found") + F.col("wrong")), 6).alias("f1"))


@query("meas_prf_pairs", with_fixtures("select count(*) filter (a.name = b.name and a.spouse = b.spouse) as found, count(*) filter (a.true_eid = b.true_eid) as wanted, count(*) filter (a.true_eid = b.true_eid and a.name = b.name and a.spouse = b.spouse) as hit from person_v a join person_v b on a.tid < b.tid and (a.true_eid = b.true_eid or (a.name = b.name and a.spouse = b.spouse))", "person_v"))
def _(spark, d):
    """Pair counts from the contingency of groups: no pair is made."""
    p = fixture(spark, d, "person_v")
    half = F.expr("cast(n * (n - 1) / 2 as bigint)")

    def pairs(*keys):
        return p.groupBy(*keys).agg(F.count("*").alias("n")).agg(F.sum(half).alias("v"))

    return pairs("name", "spouse").withColumnRenamed("v", "found").crossJoin(pairs("true_eid").withColumnRenamed("v", "wanted")).crossJoin(pairs("true_eid", "name", "spouse").withColumnRenamed("v", "hit"))


@query("meas_coverage", with_fixtures(f"select count(distinct tid) as covered from ({COVER}) x", "person_v"))
def _(spark, d):
    return spark.sql(COVER.replace("person_v", "{person_v}"), person_v=fixture(spark, d, "person_v")).agg(F.count_distinct("tid").alias("covered"))


@query("base_features", with_fixtures("select tid, count(*) over (partition by region) as freq, length(region) as len, count(*) over (partition by nation, region) as together from person_v where region is not null", "person_v"))
def _(spark, d):
    p = fixture(spark, d, "person_v").where("region is not null").withColumn("nk", F.coalesce("nation", F.lit(""))).select("tid", "nk", "region")
    a = p.groupBy("region").agg(F.count("*").alias("freq"))
    b = p.groupBy("nk", "region").agg(F.count("*").alias("together"))
    return p.join(a, "region").join(b, ["nk", "region"]).select("tid", "freq", F.length("region").cast("bigint").alias("len"), "together")


@query("base_forest")
def _(spark, d):
    """The feature-forest cleaner: detects wrong regions from cell features, trained on a tenth with known truth."""
    from pyspark.ml.classification import RandomForestClassifier
    from pyspark.ml.feature import VectorAssembler

    p = fixture(spark, d, "person_v").where("region is not null")
    a = p.groupBy("region").agg(F.count("*").alias("freq"))
    b = p.groupBy(F.coalesce("nation", F.lit("")).alias("nk"), "region").agg(F.count("*").alias("together"))
    x = p.withColumn("nk", F.coalesce("nation", F.lit(""))).join(a, "region").join(b, ["nk", "region"]).select("tid", "freq", "together", F.length("region").alias("len"), F.expr("cast(region <> true_region as double)").alias("label"))
    v = VectorAssembler(inputCols=["freq", "together", "len"], outputCol="features").transform(x)
    told = RandomForestClassifier(numTrees=20, maxDepth=5, seed=3).fit(v.where("tid % 11 = 0")).transform(v.where("tid % 11 <> 0"))
    return told.agg(F.count_if(F.expr("prediction = 1")).alias("found"), F.count_if(F.expr("label = 1")).alias("wrong"), F.count_if(F.expr("prediction = 1 and label = 1")).alias("hit"))


@query("wl_turns", "select conv_id, count(*) as turns, max(turn) - min(turn) + 1 - count(*) as gaps from conversations group by conv_id")
def _(spark, d):
    return fixture(spark, d, "conversations").groupBy("conv_id").agg(F.count("*").alias("turns"), (F.max("turn") - F.min("turn") + 1 - F.count("*")).alias("gaps"))


@query("wl_natural_keys", "select count(*) as n, count(distinct (l_orderkey, l_linenumber)) as kinds from lineitem")
def _(spark, d):
    return fixture(spark, d, "lineitem").agg(F.count("*").alias("n"), F.count_distinct("l_orderkey", "l_linenumber").alias("kinds"))


@query("wl_copies", "select md5(text) as h, count(*) as n, min(doc_id) as first_id from documents group by text having count(*) > 1")
def _(spark, d):
    return fixture(spark, d, "documents").groupBy("text").agg(F.count("*").alias("n"), F.min("doc_id").alias("first_id")).where("n > 1").select(F.md5("text").alias("h"), "n", "first_id")




CONSTANTS = " union all ".join(f"select '{a}' as body, {a} as value, '{b}' as head, {b} as told from person_v where {a} is not null and {b} is not null" for a, b in PAIRS)


@query("disc_constant_rules", with_fixtures(f"""with n as (select body, value, head, told, count(*) as n from ({CONSTANTS}) x group by body, value, head, told)
 select body, value, head, arg_max(told, (n, told)) as told, cast(sum(n) as bigint) as rows, round(max(n) / sum(n), 6) as confidence from n group by body, value, head having sum(n) >= 20 and max(n) / sum(n) >= 0.8""", "person_v"))
def _(spark, d):
    """Constants that settle constants, over all rows."""
    return constant_rules(fixture(spark, d, "person_v"), ATTRS, 20, 0.8)


@query("disc_bootstrap")
def _(spark, d):
    """Mining and cleaning in turn until no new rule comes."""
    from ..rules.engine import fd_shape, majority_values

    def clean(df, rules):
        for r in rules:
            _, xs, b, _ = fd_shape(r)
            df = df.join(majority_values(df, xs, b), xs, "left").withColumn(b, F.coalesce("__top", b)).drop("__top").select(*df.columns)
        return df

    found, _, cycles = bootstrap(fixture(spark, d, "person_v").select("tid", *ATTRS), "person_v", ATTRS, Config(confidence=0.8, longest=1), clean)
    return spark.createDataFrame([(m.rule.name, cycles) for m in found], "rule string, cycles int")
