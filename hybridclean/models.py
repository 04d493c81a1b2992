"""Models as pair tables: registry, blocking, locality-sensitive hashing, filter and verify, and simple trained ones.

A model predicate is evaluated once, before rules are mined or applied: blocks give candidates, the score verifies them, and rules
join the pair table. Hash codes are columns, so a model becomes an equality that a join can use.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .session import cut_lineage, stored

PRIME = 2147483647
#: Rows of a block that may be paired freely; larger blocks are split by a second key.
LARGEST_BLOCK = 1000
#: Buckets of words whose counts the driver holds to put words in order of frequency, and ids it may broadcast.
BUCKETS = 1 << 21
#: Bytes of sets that may always go with pairs at once.
CARRIED = 1 << 26


@dataclass(frozen=True)
class RegisteredModel:
    """score: SQL over {a} and {b}; blocks: kinds of blocking keys for it; attributes it is meant for."""

    name: str
    score: str
    threshold: float
    blocks: tuple[tuple[str, int], ...] = (("token", 0),)
    attributes: tuple[str, ...] = ()
    version: int = 1


@dataclass
class ModelRegistry:
    models: dict[str, list[RegisteredModel]] = field(default_factory=dict)

    def register(self, model: RegisteredModel) -> RegisteredModel:
        """Keeps every version; a name registered again gets the next one."""
        kept = self.models.setdefault(model.name, [])
        kept.append(RegisteredModel(model.name, model.score, model.threshold, model.blocks, model.attributes, len(kept) + 1))
        return kept[-1]

    def latest(self, name: str) -> RegisteredModel:
        return self.models[name][-1]

    def for_attribute(self, attr: str) -> list[str]:
        return sorted(n for n, v in self.models.items() if attr in v[-1].attributes)


# ------------------------------------------------------------------------------------------ blocking


def tokens(text: Column) -> Column:
    """Distinct space-separated words, lower case."""
    return F.array_distinct(F.array_remove(F.split(F.lower(text), " "), ""))


def block_by(df: DataFrame, id: str, text: str, kind: str, size: int = 4) -> DataFrame:
    """(id, block): token (every word), prefix (`size` characters), soundex (of the first word), minhash (`size` bands)."""
    t = F.col(text)
    if kind == "token":
        return df.select(id, F.explode(tokens(t)).alias("block"))
    if kind == "prefix":
        return df.where(F.length(t) > 0).select(id, F.lower(F.substring(t, 1, size)).alias("block"))
    if kind == "soundex":
        return df.where(F.length(t) > 0).select(id, F.soundex(F.split(t, " ")[0]).alias("block"))
    if kind == "minhash":
        return minhash_bands(df, id, tokens(t), bands=size)
    raise ValueError(kind)


def sorted_neighbours(df: DataFrame, id: str, text: str, width: int = 3, part: str | None = None) -> DataFrame:
    """Pairs (a, b), a < b, of rows at most `width` places apart in the order of the text.

    The order is that of each `part` (by default of the first character), so no task sorts the whole table.
    """
    key = F.substring(F.lower(F.col(text)), 1, 1) if part is None else F.col(part)
    w = Window.partitionBy("__p").orderBy(text, id)
    rows = df.select(id, text, key.alias("__p"))
    near = rows.withColumn("__n", F.array(*(F.lead(id, i).over(w) for i in range(1, width + 1)))).select(F.col(id).alias("x"), F.explode("__n").alias("y"))
    return near.where("y is not null").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def token_codes(words: Column) -> Column:
    """31 bits of the digest of each word, alike in every engine."""
    return F.transform(words, lambda w: F.conv(F.substring(F.md5(w.cast("binary")), 1, 8), 16, 10).cast("bigint") % PRIME)


def multipliers(k: int) -> list[tuple[int, int]]:
    """Factors and summands of k permutations, by a rule."""
    return [((7919 * (i + 1) * (i + 3) + 13) % 1_000_003, (104_729 * (i + 2) + 7 * i * i) % PRIME) for i in range(k)]


def minhash(words: Column, k: int) -> Column:
    """Signature: for each permutation the least permuted code; null for no words."""
    x = token_codes(words)
    return F.when(F.size(words) > 0, F.transform(F.array(*(F.struct(F.lit(a).cast("bigint").alias("a"), F.lit(b).cast("bigint").alias("b")) for a, b in multipliers(k))), lambda m: F.array_min(F.transform(x, lambda v: (m["a"] * v + m["b"]) % PRIME))))


def minhash_bands(df: DataFrame, id: str, words: Column, bands: int = 8, rows: int = 2) -> DataFrame:
    """(id, block): a block for each band of the signature; sets of similarity s share one with chance 1 - (1 - s^rows)^bands."""
    return banded(df.select(id, words.alias("__w")), id, "__w", bands, rows).select(id, F.explode("bands").alias("block"))


def banded(df: DataFrame, id: str, words: str, bands: int = 8, rows: int = 2) -> DataFrame:
    """The rows that have words, with `bands`, the blocks of each; other columns are kept.

    Words, their codes and the signature are each made inside a generator, so that no later use makes them again.
    """
    others = [c for c in df.columns if c != words]
    made = df.select(*others, F.explode(F.array(F.col(words))).alias(words)).where(F.size(words) > 0)
    coded = made.select(*others, words, F.explode(F.array(token_codes(F.col(words)))).alias("__x"))
    least = F.array(*(F.expr(f"array_min(transform(__x, v -> ({a}L * v + {b}L) % {PRIME}L))") for a, b in multipliers(bands * rows)))
    sig = coded.select(*others, words, F.explode(F.array(least)).alias("__s"))
    return sig.select(*others, words, F.array(*(F.concat_ws("/", F.lit(str(i)), *(F.get("__s", i * rows + j).cast("string") for j in range(rows))) for i in range(bands))).alias("bands"))


def count_candidates(rows: DataFrame, id: str, bands: int = 8, parts: int = 8) -> DataFrame:
    """(candidates): pairs of rows that share a band, counted at the first band they share, so no pair is stored.

    Bands are told apart by 64-bit hashes, and a row is filed under each with those before it; blocks over `LARGEST_BLOCK` rows are dealt in parts.
    """
    coded = rows.select(id, F.explode(F.array(F.array(*(F.xxhash64(F.get("bands", F.lit(i))) for i in range(bands))))).alias("codes"))
    filed = coded.select(id, F.posexplode("codes").alias("k", "block"), "codes").select(F.col(id).alias("a"), "k", "block", F.slice("codes", 1, F.col("k")).alias("x"))
    large = filed.groupBy("block").agg(F.count("*").alias("n")).where(F.col("n") > LARGEST_BLOCK).select("block", F.lit(True).alias("large"))
    filed = filed.join(large, "block", "left")
    x = filed.withColumn("part", F.when(F.col("large"), F.pmod(F.xxhash64("a"), F.lit(parts))).otherwise(F.lit(0).cast("bigint"))).drop("large")
    y = filed.withColumn("part", F.explode(F.when(F.col("large"), F.array(*(F.lit(i).cast("bigint") for i in range(parts)))).otherwise(F.array(F.lit(0).cast("bigint"))))).select(F.col("a").alias("b"), "block", F.col("x").alias("y"), "part")
    earlier = " or ".join(f"(k > {i} and get(x, {i}) = get(y, {i}))" for i in range(bands - 1)) or "false"
    return x.join(y, ["block", "part"]).where(f"a < b and not ({earlier})").agg(F.count("*").alias("candidates"))


def rarest_words(held, threshold: float):
    """For mapInArrow over (id, codes of words): (id, n, p, w), the words of each row of which sets as similar as the threshold share one.

    held: a broadcast array, in how many rows the words of each bucket of codes are. Words are in that order, then in that of their codes; p is
    the place of a word, n their number. A word alone in its bucket is in one row only and files nothing.
    """

    def run(batches):
        counts = held.value
        for batch in batches:
            lists = batch.column(1)
            words, ends = lists.flatten().to_numpy(), np.diff(lists.offsets.to_numpy())
            row, n = np.repeat(np.arange(len(ends)), ends), np.repeat(ends, ends)
            df = counts[words & (len(counts) - 1)]
            order = np.lexsort((words, df, row))
            p = np.arange(len(words)) - np.repeat(np.cumsum(ends) - ends, ends) + 1
            kept = (p <= n - np.ceil((threshold - 1e-9) * n) + 1) & (df[order] > 1)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row[kept])), pa.array(n[kept], pa.int32()), pa.array(p[kept], pa.int32()), pa.array(words[order][kept], pa.int64())], ["id", "n", "p", "w"])

    return run


def bucket_counts(coded: DataFrame, buckets: int) -> np.ndarray:
    """How many words of all rows fall into each bucket of codes, 0 for one."""
    n = coded.select(F.explode("codes").alias("w")).groupBy(F.col("w").bitwiseAND(buckets - 1).cast("int").alias("k")).agg(F.count("*").cast("int").alias("n")).where("n > 1").toArrow()
    out = np.zeros(buckets, dtype=np.int32)
    out[n.column("k").to_numpy()] = n.column("n").to_numpy()
    return out


def similar_sets(rows: DataFrame, id: str, words: str, threshold: float, *keep: str) -> DataFrame:
    """(a, b, score, x_<keep>, y_<keep>): all pairs a < b of word sets with a Jaccard similarity of the threshold or more; words hold no space.

    Such sets share a word among the rarest of each, as many as could be missing in the other and one more; a pair is formed at a
    shared word only if sizes and what follows that word in both allow the similarity. Words are told apart by 64-bit hashes until sets
    are compared, and ordered by the counts of `BUCKETS` buckets of them: any order gives the same pairs. Pairs are verified
    in as many passes as keep the sets that go with them, at most, at twice the sets there are or `CARRIED`, so shuffles can go in between.
    """
    coded = rows.select(F.col(id).alias("id"), F.transform(words, lambda w: F.xxhash64(w)).alias("codes"))
    held = rows.sparkSession.sparkContext.broadcast(bucket_counts(coded, BUCKETS))
    kind = rows.schema[id].dataType.simpleString()
    first = coded.mapInArrow(rarest_words(held, threshold), f"id {kind}, n int, p int, w bigint")
    t = f"{threshold - 1e-9!r}D"
    x, y = (first.select(F.col("id").alias(end), "w", F.col("n").alias(f"n_{end}"), F.col("p").alias(f"p_{end}")) for end in ("a", "b"))
    fits = f"least(n_a, n_b) >= {t} * greatest(n_a, n_b) and (1 + {t}) * (1 + least(n_a - p_a, n_b - p_b)) >= {t} * (n_a + n_b)"
    pairs = stored(x.join(y, "w").where(f"a < b and {fits}").select("a", "b").distinct())
    met = pairs.select(F.col("a").alias(id)).unionByName(pairs.select(F.col("b").alias(id))).distinct()
    few = met.count() <= BUCKETS
    sizes = rows.join(F.broadcast(met) if few else met, id, "left_semi").agg(F.sum(F.octet_length(F.concat_ws(" ", words))), F.count("*")).first()
    passes = -(-pairs.count() * (sizes[0] or 0) // (max(1, sizes[1]) * max(2 * (sizes[0] or 0), CARRIED)))
    if passes < 2:
        return verified(rows, id, words, pairs, threshold, keep, few)
    parts = [stored(verified(rows, id, words, pairs.where(F.pmod(F.xxhash64("b"), F.lit(passes)) == i), threshold, keep, few)) for i in range(passes)]
    return reduce(DataFrame.unionByName, parts)


def verified(rows: DataFrame, id: str, words: str, pairs: DataFrame, threshold: float, keep: tuple[str, ...], few: bool) -> DataFrame:
    """(a, b, score, x_<keep>, y_<keep>) of the pairs that reach the threshold; only their sets are sent, as text; few: their ids may be broadcast."""
    both = pairs
    for end, name in (("a", "x"), ("b", "y")):
        asked = pairs.select(F.col(end).alias(id)).distinct()
        sets = rows.join(F.broadcast(asked) if few else asked, id, "left_semi")
        both = both.join(sets.select(F.col(id).alias(end), F.concat_ws(" ", words).alias(f"__{end}"), *(F.col(k).alias(f"{name}_{k}") for k in keep)), end)
    kept = [f"{name}_{k}" for name in "xy" for k in keep]
    split = both.select("a", "b", *kept, F.explode(F.array(F.struct(F.split("__a", " ").alias("a"), F.split("__b", " ").alias("b")))).alias("__s"))
    common = split.select("a", "b", *kept, (F.size("__s.a") + F.size("__s.b")).alias("__n"), F.explode(F.array(F.size(F.array_intersect("__s.a", "__s.b")))).alias("__c"))
    return common.select("a", "b", (F.col("__c") / (F.col("__n") - F.col("__c"))).alias("score"), *kept).where(F.col("score") >= threshold)


def plane_sign(i: int, j: int) -> int:
    """The i-th component of the j-th hyperplane, plus or minus one, by a rule."""
    return 1 if (i * i * 31 + j * j * 17 + i * j * 29 + 7 * i + 3 * j) % 101 % 2 else -1


def hyperplane_bands(df: DataFrame, id: str, vector: str, dims: int, bands: int = 12, bits: int = 6) -> DataFrame:
    """(id, block): signs of random projections, `bits` to a band; vectors at an angle of p half turns share a band with chance 1 - (1 - (1 - p)^bits)^bands."""
    whole = F.transform(F.col(vector), lambda v: F.round(v * 10000).cast("bigint"))
    rows = df.select(id, whole.alias("__v")).where(f"size(__v) = {dims} and not exists(__v, x -> x is null)")

    def bit(j):
        signs = F.array(*(F.lit(plane_sign(i, j)).cast("bigint") for i in range(dims)))
        return F.when(F.aggregate(F.zip_with("__v", signs, lambda a, b: a * b), F.lit(0).cast("bigint"), lambda s, x: s + x) >= 0, "1").otherwise("0")

    return rows.select(id, F.explode(F.array(*(F.concat(F.lit(f"{k}/"), *(bit(k * bits + j) for j in range(bits))) for k in range(bands)))).alias("block"))


def candidate_pairs(blocks: DataFrame, id: str) -> DataFrame:
    """(a, b), a < b, of rows that share a block. Blocks over `LARGEST_BLOCK` rows tell nothing apart and raise, for pairs of them are quadratic."""
    blocks = cut_lineage(blocks.distinct())
    most = blocks.groupBy("block").count().agg(F.max("count")).first()[0] or 0
    if most > LARGEST_BLOCK:
        raise ValueError(f"a block holds {most} rows; block by more bands or longer keys")
    x, y = blocks.select(F.col(id).alias("a"), "block"), blocks.select(F.col(id).alias("b"), "block")
    return x.join(y, "block").where("a < b").select("a", "b").distinct()


def precompute_pairs(df: DataFrame, id: str, text: str, candidates: DataFrame, score: Callable[[Column, Column], Column], threshold: float) -> DataFrame:
    """(a, b, score) of the candidates that the model accepts."""
    x, y = df.select(F.col(id).alias("a"), F.col(text).alias("__x")), df.select(F.col(id).alias("b"), F.col(text).alias("__y"))
    return candidates.join(x, "a").join(y, "b").select("a", "b", score(F.col("__x"), F.col("__y")).alias("score")).where(F.col("score") >= threshold)


def token_jaccard(x: Column, y: Column) -> Column:
    a, b = tokens(x), tokens(y)
    return F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b))


# ------------------------------------------------------------------------------------------ normalisers and trained models


def parse_address(text: Column) -> Column:
    """struct(number, place, street) of "<number> <place> <street word>"."""
    return F.struct(
        F.regexp_extract(text, r"^([0-9]+) ", 1).alias("number"),
        F.regexp_extract(text, r"^[0-9]+ (\S+) ", 1).alias("place"),
        F.regexp_extract(text, r"(\S+)$", 1).alias("street"),
    )


def sku_category(kind: Column) -> Column:
    """Category of a commodity: the first word of its type, lower case; unknown for an empty one."""
    return F.coalesce(F.nullif(F.lower(F.split(kind, " ")[0]), F.lit("")), F.lit("unknown"))


def train_text_model(docs: DataFrame, labels: DataFrame, label: str, features: int = 1 << 12):
    """A logistic model on hashed word counts; returns a function that adds `score` to a frame with `text`."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import HashingTF, RegexTokenizer

    rows = docs.join(labels.select("doc_id", F.col(label).cast("double").alias("label")), "doc_id").select(F.coalesce("text", F.lit("")).alias("text"), "label")
    stages = [RegexTokenizer(inputCol="text", outputCol="words", pattern=r"\s+"), HashingTF(inputCol="words", outputCol="features", numFeatures=features), LogisticRegression(maxIter=20, regParam=0.01)]
    model = Pipeline(stages=stages).fit(rows)

    def score(df: DataFrame) -> DataFrame:
        from pyspark.ml.functions import vector_to_array

        told = model.transform(df.withColumn("text", F.coalesce("text", F.lit(""))))
        return told.withColumn("score", vector_to_array("probability")[1]).select(*df.columns, "score")

    return score


def label_vote(votes: DataFrame, id: str = "tid") -> DataFrame:
    """(id, label, votes) by majority over labelling functions' rows (id, label); a tie gives no label."""
    n = votes.where("label is not null").groupBy(id, "label").agg(F.count("*").alias("votes"))
    top = n.groupBy(id).agg(F.max("votes").alias("votes"))
    won = n.join(top, [id, "votes"])
    return won.groupBy(id, "votes").agg(F.min("label").alias("label"), F.count("*").alias("k")).where("k = 1").select(id, "label", "votes")


def uncertain(scored: DataFrame, k: int, id: str = "tid") -> DataFrame:
    """The k rows whose score is nearest to one half: what to ask people next."""
    return scored.orderBy(F.abs(F.col("score") - 0.5), id).limit(k)


def purchase_scores(orders: DataFrame, lines: DataFrame) -> DataFrame:
    """(user, item, n): how often a user bought an item: what the recommender learns from."""
    return orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.col("o_custkey").alias("user"), F.col("l_partkey").alias("item")).agg(F.count("*").alias("n"))


def recommender(bought: DataFrame, rank: int = 8, rounds: int = 5):
    """Implicit-feedback factorisation; returns a function that scores (user, item) rows."""
    from pyspark.ml.recommendation import ALS

    rows = bought.select(F.col("user").cast("int").alias("user"), F.col("item").cast("int").alias("item"), F.col("n").cast("float").alias("n"))
    model = ALS(userCol="user", itemCol="item", ratingCol="n", implicitPrefs=True, rank=rank, maxIter=rounds, seed=1, coldStartStrategy="nan").fit(rows)
    return lambda pairs: model.transform(pairs.select(F.col("user").cast("int").alias("user"), F.col("item").cast("int").alias("item"))).select("user", "item", F.coalesce(F.nanvl("prediction", F.lit(0.0)), F.lit(0.0)).alias("score"))
