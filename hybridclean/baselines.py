"""Baselines: an evidence-set miner, a text-to-text repairer and a feature-forest cleaner.

The latter two are stand-ins: the published ones are large pretrained networks and their features; scores are not comparable.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .discover import Config, evidence, minimal_covers, predicate_space
from .models import minhash_bands, tokens


def mine_denials(df: DataFrame, attrs: list[str], config: Config = Config()) -> list[tuple[tuple[str, ...], str]]:
    """(body, head) of dependencies that hold on all pairs but a share of 1 - confidence, by covers of the complements of evidence masks.

    Masks that are rare in all are taken for errors, as an evidence-set miner does; nothing is pruned by support.
    """
    space = predicate_space(df, attrs)
    rows = sorted(((r.mask, r.n) for r in evidence(df, space).collect()), key=lambda r: r[1])
    total, dropped, kept = sum(n for _, n in rows), 0, []
    for mask, n in rows:
        if dropped + n <= (1 - config.confidence) * total:
            dropped += n
        else:
            kept.append(mask)
    out = []
    for h, head in enumerate(space):
        # body and not head may not occur: a body is a set whose complement of each mask without the head is met
        masks = [m for m in kept if not m >> h & 1]
        for cover in minimal_covers([m | 1 << h for m in masks], len(space), config.longest):
            if h not in cover and masks:
                out.append((tuple(space[i].a for i in sorted(cover)), head.a))
    return sorted(out)


def text_repairs(df: DataFrame, train: DataFrame, context: list[str], attr: str, truth: str, bands: int = 12) -> DataFrame:
    """(tid, value): the true value of the training row whose context, written as text, is nearest by shared words.

    Neighbours come from hashed bands of the words; ties go to the most frequent, then the least value.
    """
    def said(x):
        return F.array_distinct(F.array(*(F.concat(F.lit(f"{c}="), F.coalesce(F.col(c).cast("string"), F.lit(""))) for c in context)))

    learned = train.where(F.col(truth).isNotNull()).groupBy(said(train).alias("__w"), F.col(truth).alias("__t")).agg(F.count("*").alias("__n"))
    learned = learned.groupBy("__w").agg(F.max(F.struct("__n", "__t")).alias("m")).select("__w", F.col("m.__t").alias("__t"), F.xxhash64("__w").alias("lid"))
    asked = df.select("tid", said(df).alias("__w"))
    kinds = asked.select("__w").distinct().withColumn("kid", F.xxhash64("__w"))
    x, y = minhash_bands(kinds, "kid", F.col("__w"), bands, 1), minhash_bands(learned, "lid", F.col("__w"), bands, 1)
    met = x.join(y, "block").select("kid", "lid").distinct().join(kinds.withColumnRenamed("__w", "__a"), "kid").join(learned, "lid")
    close = met.groupBy("kid", "__t").agg(F.max(F.size(F.array_intersect("__a", "__w"))).alias("s"), F.count("*").alias("n"))
    best = close.groupBy("kid").agg(F.max_by("__t", F.struct("s", "n", "__t")).alias("value"))
    return asked.join(kinds, "__w").join(best, "kid").select("tid", F.col("value").cast("string").alias("value"))


def forest_cleaner(df: DataFrame, attr: str, truth: str, context: list[str], train: str, trees: int = 20) -> DataFrame:
    """(tid, value): cells that a forest over frequencies takes for wrong, with the value most frequent in their context.

    Trained on the rows that the SQL condition `train` selects, where the truth is known.
    """
    from pyspark.ml.classification import RandomForestClassifier
    from pyspark.ml.feature import VectorAssembler

    keys = {c: F.coalesce(F.col(c).cast("string"), F.lit("")) for c in [attr, *context]}
    x = df.select("tid", *(k.alias(f"k_{c}") for c, k in keys.items()), F.col(attr).isNull().cast("double").alias("none"), (~F.col(attr).eqNullSafe(F.col(truth))).cast("double").alias("label"), F.expr(train).alias("learn"))
    features = ["none"]
    x = x.join(x.groupBy(f"k_{attr}").agg(F.count("*").cast("double").alias("freq")), f"k_{attr}")
    features.append("freq")
    for c in context:
        both, alone = x.groupBy(f"k_{c}", f"k_{attr}").agg(F.count("*").alias("b")), x.groupBy(f"k_{c}").agg(F.count("*").alias("n"))
        x = x.join(both.join(alone, f"k_{c}").select(f"k_{c}", f"k_{attr}", (F.col("b") / F.col("n")).alias(f"share_{c}")), [f"k_{c}", f"k_{attr}"])
        features.append(f"share_{c}")
    v = VectorAssembler(inputCols=features, outputCol="features").transform(x)
    model = RandomForestClassifier(numTrees=trees, maxDepth=5, seed=3).fit(v.where("learn"))
    bad = model.transform(v.where("not learn")).where("prediction = 1")
    first = f"k_{context[0]}"
    per = x.where(F.col("none") == 0).groupBy(first, F.col(f"k_{attr}").alias("value")).agg(F.count("*").alias("n"))
    best = per.groupBy(first).agg(F.max_by("value", F.struct("n", "value")).alias("value"))
    return bad.join(best, first).select("tid", "value")
