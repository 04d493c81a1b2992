"""Model predicates as pair tables, blocking variants, hashing, normalisers and labels as named queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..catalog import query
from ..fixtures import fixture, with_fixtures
from ..models import PRIME, banded, block_by, count_candidates, hyperplane_bands, label_vote, minhash_bands, multipliers, parse_address, plane_sign, purchase_scores, recommender, similar_sets, sku_category, sorted_neighbours, tokens, train_text_model, uncertain
from ..session import stored

# distinct texts stand for their copies: ids are the least of each text
TEXTS = "select min(doc_id) as id, text from documents where text is not null group by text"
WORDS = f"select id, text, list_filter(list_distinct(string_split(lower(text), ' ')), lambda w: w <> '') as ws from ({TEXTS}) t"
BANDS, ROWS = 8, 2


def sql_signature(i: int) -> str:
    a, b = multipliers(BANDS * ROWS)[i]
    return f"list_min(list_transform(xs, lambda v: ({a} * v + {b}) % {PRIME}))"


SIGNED = f"select id, text, ws, list_transform(ws, lambda w: cast(('0x' || substr(md5(w), 1, 8)) as bigint) % {PRIME}) as xs from ({WORDS}) w where len(ws) > 0"
BANDED = " union all ".join(f"select id, '{i}/' || " + " || '/' || ".join(f"cast({sql_signature(i * ROWS + j)} as varchar)" for j in range(ROWS)) + " as block from s" for i in range(BANDS))
CANDIDATES = f"s as materialized ({SIGNED}), bl as ({BANDED}), c as (select distinct x.id as a, y.id as b from bl x join bl y on x.block = y.block and x.id < y.id)"
JACCARD = "len(list_intersect(x.ws, y.ws)) / cast(len(list_distinct(list_concat(x.ws, y.ws))) as double)"


def texts(spark, d):
    return fixture(spark, d, "documents").where("text is not null").groupBy("text").agg(F.min("doc_id").alias("id")).select("id", "text")


def banded_texts(spark, d):
    """(id, ws, bands) of distinct texts with words, stored."""
    words = texts(spark, d).select("id", tokens(F.col("text")).alias("ws"))
    return stored(banded(words, "id", "ws", BANDS, ROWS))


@query("model_minhash_bands", f"with {CANDIDATES} select id, block from bl")
def _(spark, d):
    return minhash_bands(texts(spark, d), "id", tokens(F.col("text")), BANDS, ROWS)


@query("model_pairs_documents", f"with {CANDIDATES} select a, b, round({JACCARD}, 6) as score from c join s x on x.id = a join s y on y.id = b where {JACCARD} >= 0.8")
def _(spark, d):
    """Near copies among distinct documents: hashing proposes, word sets verify."""
    return similar_sets(banded_texts(spark, d), "id", "ws", 0.8, "bands").where(F.arrays_overlap("x_bands", "y_bands")).select("a", "b", F.round("score", 6).alias("score"))


@query("model_blocking_quality", f"""with {CANDIDATES}, t as (select x.id as a, y.id as b from s x join s y on x.id < y.id and {JACCARD} >= 0.8), n as (select count(*) as n from s)
 select (select count(*) from c) as candidates, (select count(*) from t) as true_pairs, (select count(*) from c join t using (a, b)) as met, round((select count(*) from c join t using (a, b)) / (select count(*) from t), 6) as completeness,
 round(1 - (select count(*) from c) / (n * (n - 1) / 2), 6) as reduction from n""")
def _(spark, d):
    t = banded_texts(spark, d)
    truth = similar_sets(t, "id", "ws", 0.8, "bands").agg(F.count("*").alias("true_pairs"), F.count_if(F.arrays_overlap("x_bands", "y_bands")).alias("met"))
    total = t.agg((F.count("*") * (F.count("*") - 1) / 2).alias("total"))
    told = count_candidates(t, "id", BANDS).crossJoin(truth).crossJoin(total)
    completeness = F.when(F.col("true_pairs") > 0, F.round(F.col("met") / F.col("true_pairs"), 6)).alias("completeness")
    return told.select("candidates", "true_pairs", "met", completeness, F.round(1 - F.col("candidates") / F.greatest("total", F.lit(1.0)), 6).alias("reduction"))


DIMS, VBANDS, VBITS = 64, 12, 6


def sql_bit(j: int) -> str:
    signs = "[" + ",".join(str(plane_sign(i, j)) for i in range(DIMS)) + "]"
    return f"case when list_sum(list_transform(list_zip(v, {signs}), lambda p: p[1] * p[2])) >= 0 then '1' else '0' end"


VECTORS = "select vec_id, list_transform(embedding, lambda x: cast(round(cast(x as double) * 10000) as bigint)) as v from embeddings"
VBLOCKS = " union all ".join(f"select vec_id, '{k}/' || " + " || ".join(sql_bit(k * VBITS + j) for j in range(VBITS)) + f" as block from ({VECTORS}) e" for k in range(VBANDS))


@query("model_hyperplane_bands", f"select vec_id, block from ({VBLOCKS}) z")
def _(spark, d):
    e = fixture(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("embedding"))
    return hyperplane_bands(e, "vec_id", "embedding", DIMS, VBANDS, VBITS)


PARTS = "select p_partkey as tid, p_name as name from part"
for kind, size, sql in (
    ("token", 0, "select distinct tid, unnest(list_filter(list_distinct(string_split(lower(name), ' ')), lambda w: w <> '')) as block from p"),
    ("prefix", 4, "select tid, lower(substr(name, 1, 4)) as block from p where length(name) > 0"),
):
    query(f"model_block_{kind}", f"with p as ({PARTS}) {sql}")(lambda spark, d, kind=kind, size=size: block_by(fixture(spark, d, "part").selectExpr("p_partkey as tid", "p_name as name"), "tid", "name", kind, size))


@query("model_block_soundex")
def _(spark, d):
    return block_by(fixture(spark, d, "part").selectExpr("p_partkey as tid", "p_name as name"), "tid", "name", "soundex")


@query("model_sorted_neighbours", f"with p as ({PARTS}), w as (select tid, lead(tid, 1) over q as n1, lead(tid, 2) over q as n2 from p window q as (partition by lower(substr(name, 1, 1)) order by name, tid)) select distinct least(tid, n) as a, greatest(tid, n) as b from (select tid, n1 as n from w union all select tid, n2 from w) z where n is not null")
def _(spark, d):
    return sorted_neighbours(fixture(spark, d, "part").selectExpr("p_partkey as tid", "p_name as name"), "tid", "name", 2)


@query("model_address", with_fixtures("select tid, regexp_extract(home, '^([0-9]+) ', 1) as number, regexp_extract(home, '^[0-9]+ ([^ ]+) ', 1) as place, regexp_extract(home, '([^ ]+)$', 1) as street, r_name as province from person_v left join nation on n_name = regexp_extract(home, '^[0-9]+ ([^ ]+) ', 1) left join region on n_regionkey = r_regionkey where home is not null", "person_v"))
def _(spark, d):
    """Street, city and province of a home; the province from the dictionary of nations, which is small."""
    n = fixture(spark, d, "nation").join(fixture(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_name").alias("place"), F.col("r_name").alias("province"))
    return fixture(spark, d, "person_v").where("home is not null").select("tid", parse_address(F.col("home")).alias("a")).select("tid", "a.*").join(n, "place", "left").select("tid", "number", "place", "street", "province")


@query("model_sku_category", "select p_partkey, lower(string_split(p_type, ' ')[1]) as category from part")
def _(spark, d):
    return fixture(spark, d, "part").select("p_partkey", sku_category(F.col("p_type")).alias("category"))


VOTES = "select p_partkey as tid, case when p_size > 25 then 1 else 0 end as label from {part} union all select p_partkey, case when p_retailprice > 950 then 1 else 0 end from {part} union all select p_partkey, case when p_name like '%a%' then 1 else 0 end from {part}"


@query("model_label_vote", f"with v as ({VOTES.format(part='part')}), n as (select tid, label, count(*) as votes from v group by tid, label) select tid, label, votes from n where votes >= 2")
def _(spark, d):
    return label_vote(spark.sql(VOTES, part=fixture(spark, d, "part")))


@query("model_uncertain", "select p_partkey as tid, (p_partkey % 1000) / 1000.0 as score from part order by abs((p_partkey % 1000) / 1000.0 - 0.5), p_partkey limit 10")
def _(spark, d):
    return uncertain(fixture(spark, d, "part").select(F.col("p_partkey").alias("tid"), ((F.col("p_partkey") % 1000) / 1000).alias("score")), 10)


@query("model_text_quality")
def _(spark, d):
    """The text classifier's accuracy on labelled documents held out by id."""
    docs, labels = fixture(spark, d, "documents"), fixture(spark, d, "labels")
    score = train_text_model(docs, labels.where("doc_id % 4 <> 2"), "quality")
    told = score(docs.join(labels.where("doc_id % 4 = 2"), "doc_id"))
    return told.agg(F.count("*").alias("n"), F.count_if(F.expr("(score >= 0.5) = (quality = 1)")).alias("right"))


@query("model_recommend_override", "select user, item from (select o_custkey as user, l_partkey as item, count(*) as n from orders join lineitem on o_orderkey = l_orderkey group by 1, 2) x where n = 1 and (user + item) % 11 = 0")
def _(spark, d):
    """A weak score (bought once), but a coupon: recommended all the same."""
    return purchase_scores(fixture(spark, d, "orders"), fixture(spark, d, "lineitem")).where("n = 1 and (user + item) % 11 = 0").select("user", "item")


@query("model_recommend")
def _(spark, d):
    """Scores of the pairs a coupon brings up, by the factorisation model."""
    bought = purchase_scores(fixture(spark, d, "orders"), fixture(spark, d, "lineitem"))
    return recommender(bought)(bought.where("(user + item) % 11 = 0"))
