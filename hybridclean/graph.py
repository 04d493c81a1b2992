"""Matching rows with graph vertices, learning which label paths encode an attribute, imputing from them and from co-occurrence."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .session import cut_lineage


def ends(edges: DataFrame, vertices: DataFrame, starts: DataFrame, path: list[str]) -> DataFrame:
    """(tid, value): labels at the ends of the walks along the path from each row's vertex; starts: (tid, vid)."""
    now = starts.select("tid", F.col("vid").alias("__at"))
    for label in path:
        step = edges.where(F.col("elabel") == label).select(F.col("src").alias("__at"), "dst")
        now = now.join(step, "__at").select("tid", F.col("dst").alias("__at"))
    return now.join(vertices.select(F.col("vid").alias("__at"), F.col("vlabel").alias("value")), "__at").select("tid", "value").distinct()


def learn_paths(df: DataFrame, attr: str, edges: DataFrame, vertices: DataFrame, starts: DataFrame, longest: int = 2) -> DataFrame:
    """(path, walks, agree, score): how often the label at the end of each label path equals the attribute where it is known."""
    known = df.where(F.col(attr).isNotNull()).select("tid", F.col(attr).cast("string").alias("__v"))
    now = known.join(starts.select("tid", "vid"), "tid").select("tid", "__v", F.col("vid").alias("__at"), F.lit("").alias("path"))
    out = None
    step = edges.select(F.col("src").alias("__at"), "elabel", "dst")
    for _ in range(longest):
        now = now.join(step, "__at").select("tid", "__v", F.col("dst").alias("__at"), F.concat_ws("/", F.nullif("path", F.lit("")), "elabel").alias("path"))
        told = now.join(vertices.select(F.col("vid").alias("__at"), "vlabel"), "__at").groupBy("path").agg(F.count("*").alias("walks"), F.count_if(F.col("vlabel") == F.col("__v")).alias("agree"))
        out = told if out is None else out.unionByName(told)
    return out.withColumn("score", F.round(F.col("agree") / F.col("walks"), 6))


def tokens(c: Column) -> Column:
    return F.array_distinct(F.split(F.lower(c), "[ #]+"))


def token_counts(a: DataFrame, b: DataFrame) -> DataFrame:
    """(token, n): how many rows of `ta` and of `tb` hold each token."""
    return a.select(F.explode("ta").alias("token")).unionByName(b.select(F.explode("tb").alias("token"))).groupBy("token").agg(F.count("*").alias("n"))


def ranked_tokens(rows: DataFrame, id: str, words: str, often: DataFrame) -> DataFrame:
    """(id, token, size, __p): the tokens of each row, its rarest at place 1."""
    told = rows.select(id, F.size(words).alias("size"), F.explode(words).alias("token")).join(often, "token")
    return told.withColumn("__p", F.row_number().over(Window.partitionBy(id).orderBy("n", "token"))).select(id, "token", "size", "__p")


def shared_one(threshold: Column) -> Column:
    """Whether a ranked token is among those of which sets as similar as the threshold share one."""
    return F.col("__p") <= F.col("size") - F.ceil((threshold - 1e-6) * F.col("size")) + 1


def her_text(df: DataFrame, name: str, vertices: DataFrame, threshold: float = 0.5) -> DataFrame:
    """(tid, vid, score): token-blocked matches by Jaccard similarity of name and label tokens."""
    a = df.where(F.col(name).isNotNull()).select("tid", tokens(F.col(name)).alias("ta"))
    b = vertices.where("vlabel is not null").select("vid", tokens(F.col("vlabel")).alias("tb"))
    # sets as similar share one of their rarest tokens, of each as many as could be missing in the other and one more
    often = token_counts(a, b)

    def filed(rows, id, words):
        return ranked_tokens(rows, id, words, often).where(shared_one(F.lit(threshold))).select(id, "token")

    pairs = filed(a, "tid", "ta").join(filed(b, "vid", "tb"), "token").select("tid", "vid").distinct()
    return token_scores(pairs.join(a, "tid").join(b, "vid")).where(F.col("score") >= threshold)


def token_scores(met: DataFrame) -> DataFrame:
    """(tid, vid, score) of pairs with their tokens `ta` and `tb`."""
    score = F.size(F.array_intersect("ta", "tb")) / F.size(F.array_union("ta", "tb"))
    return met.select("tid", "vid", F.round(score, 6).alias("score"))


def her_simulation(df: DataFrame, name: str, linked: dict[str, str], edges: DataFrame, vertices: DataFrame, rounds: int = 2, threshold: float = 0.5, targets: DataFrame | None = None) -> DataFrame:
    """Text matches re-scored by their neighbours: half label similarity, half the mean agreement of linked attributes; best vertex for each row.

    Rows match the vertices of `targets`, by default all; neighbours are any vertices. A cell agrees with a neighbour whose label is its
    value and, from the second round on, with one to which the matches of the round before lead from the same value (see `led_to`).
    Without an agreement only labels twice as similar as the threshold pass, so other pairs are formed only where an attribute agrees.
    """
    targets = vertices if targets is None else targets
    rows = df.where(F.col(name).isNotNull())
    text = rows.select("tid", tokens(F.col(name)).alias("ta"))
    label = targets.where("vlabel is not null").select("vid", tokens(F.col("vlabel")).alias("tb"))
    cells = reduce(DataFrame.unionByName, (rows.where(F.col(attr).isNotNull()).select("tid", F.lit(attr).alias("__a"), F.col(attr).cast("string").alias("__l")) for attr in linked))
    links = reduce(DataFrame.unionByName, (edges.where(F.col("elabel") == kind).select(F.col("src").alias("vid"), F.lit(attr).alias("__a"), F.col("dst").alias("__d")) for attr, kind in linked.items()))
    links = cut_lineage(links.join(targets.select("vid"), "vid", "left_semi").distinct())
    told = links.select("__a", "__d").distinct().join(vertices.select(F.col("vid").alias("__d"), F.col("vlabel").alias("__l")), "__d").where("__l is not null").select("__a", "__l", "__d", F.lit(1.0).alias("s")).distinct()
    often = token_counts(text, label)
    x, y = cut_lineage(ranked_tokens(text, "tid", "ta", often)), cut_lineage(ranked_tokens(label, "vid", "tb", often))
    far = cut_lineage(her_text(df, name, targets, 2 * threshold).select("tid", "vid", "score")) if 2 * threshold <= 1 else None
    for n in range(max(1, rounds)):
        if n:
            best = cut_lineage(best)
            told = cut_lineage(told.unionByName(led_to(best, cells, links)).groupBy("__a", "__l", "__d").agg(F.max("s").alias("s")))
        near = cells.join(told, ["__a", "__l"]).groupBy("tid", "__a", "__d").agg(F.max("s").alias("s"))
        pairs = agreeing_pairs(x, y, near, links, list(linked), threshold)
        close = token_scores(pairs.join(text, "tid").join(label, "vid")).where(F.col("score") >= threshold / 2)
        now = (close if far is None else close.unionByName(far)).distinct()
        by_attr = now.select("tid", "vid").join(near, "tid").join(links, ["vid", "__a", "__d"]).groupBy("tid", "vid", "__a").agg(F.max("s").alias("s"))
        mean = by_attr.groupBy("tid", "vid").agg((F.sum("s") / len(linked)).alias("s"))
        scored = now.join(mean, ["tid", "vid"], "left").select("tid", "vid", (0.5 * F.col("score") + 0.5 * F.coalesce("s", F.lit(0.0))).alias("score")).where(F.col("score") >= threshold)
        w = Window.partitionBy("tid").orderBy(F.desc("score"), "vid")
        best = scored.withColumn("__r", F.row_number().over(w)).where("__r = 1").drop("__r")
    return best


def agreeing_pairs(x: DataFrame, y: DataFrame, near: DataFrame, links: DataFrame, attrs: list[str], threshold: float) -> DataFrame:
    """(tid, vid) of a shared token and an agreement, without those that cannot be the best of their row.

    x, y: ranked tokens of rows and vertices; near: (tid, __a, __d, s), the neighbours with which the cells of a row agree. A pair that shares
    more than one token shares one that is not the row's most frequent. Of vertices that share only that one, have equally many tokens
    and agree by the same neighbours, scores are equal, so the smallest stands for all; whatever else it shares makes it better yet.
    """
    # by such a neighbour a pair passes only if its labels make up for what that agreement, all others being full, lacks
    least = F.greatest(F.lit(threshold / 2), 2 * threshold - (F.col("s") + (len(attrs) - 1)) / len(attrs))
    rarer = x.where("__p < size").join(near.withColumn("__least", least), "tid").where(shared_one(F.col("__least"))).select("tid", "__a", "__d", "token", "__least")
    out = rarer.join(y.join(links, "vid"), ["__a", "__d", "token"]).where(shared_one(F.col("__least"))).select("tid", "vid")
    last = x.where("__p = size").select("tid", "token")
    for k in range(1, len(attrs) + 1):
        for some in combinations(attrs, k):
            mine, theirs, at = last, y.select("vid", "token", "size"), [f"__d{i}" for i in range(k)]
            for d, attr in zip(at, some, strict=True):
                mine = mine.join(near.where(F.col("__a") == attr).select("tid", F.col("__d").alias(d)), "tid")
                theirs = theirs.join(links.where(F.col("__a") == attr).select("vid", F.col("__d").alias(d)), "vid")
            first = theirs.groupBy("token", *at, "size").agg(F.min("vid").alias("vid"))
            out = out.unionByName(mine.join(first, ["token", *at]).select("tid", "vid"))
    return out.distinct()


def led_to(best: DataFrame, cells: DataFrame, links: DataFrame) -> DataFrame:
    """(__a, __l, __d, s): of the matches with a value, the share whose vertex is linked to a neighbour; one more counts against it.

    A match is a row with its best vertex of which no other row is better.
    """
    top = F.max("score").over(Window.partitionBy("vid"))
    matched = best.withColumn("__top", top).where("score = __top").select("tid", "vid").join(cells, "tid")
    all_ = matched.join(links.select("vid", "__a").distinct(), ["vid", "__a"]).groupBy("__a", "__l").agg(F.count("*").alias("n"))
    to = matched.join(links, ["vid", "__a"]).groupBy("__a", "__l", "__d").agg(F.count("*").alias("m"))
    return to.join(all_, ["__a", "__l"]).select("__a", "__l", "__d", (F.col("m") / (F.col("n") + 1)).alias("s"))


def strengths(df: DataFrame, given: list[str], attr: str, smooth: float = 1.0, rows: DataFrame | None = None) -> DataFrame:
    """(tid, value, strength): smoothed conditional frequency of each co-occurring value given the row's other attributes.

    Candidates of a row are the values seen with one of its given values. Counts come from one aggregate for each given attribute.
    They are those of the whole frame; `rows` are those of its rows that are scored, by default all.
    """
    now = candidate_scores(df, given, attr, smooth, (df if rows is None else rows).select("tid", *given), given).select("tid", "value", F.exp("score").alias("s"))
    w = Window.partitionBy("tid")
    return now.select("tid", "value", F.round(F.col("s") / F.sum("s").over(w), 6).alias("strength"))


def candidate_scores(df: DataFrame, given: list[str], attr: str, smooth: float, rows: DataFrame, by: list[str]) -> DataFrame:
    """(tid, value, score): logarithms of unscaled strengths of the values seen with one of the attributes `by`; one that `rows` lack counts as unseen."""
    known = df.where(F.col(attr).isNotNull())
    base = known.groupBy(F.col(attr).alias("value")).agg(F.count("*").alias("n"))
    cands, logs = None, {}
    for a in (a for a in given if a in rows.columns):
        logs[a] = known.where(F.col(a).isNotNull()).groupBy(a, F.col(attr).alias("value")).agg(F.count("*").alias(f"n_{a}"))
        if a in by:
            c = rows.join(logs[a], a).select("tid", "value")
            cands = c if cands is None else cands.unionByName(c)
    now = cands.distinct().join(base, "value").join(rows, "tid")
    score = F.log(F.col("n") + smooth)
    for a in given:
        kinds = df.agg(F.count_distinct(a).alias(f"k_{a}"))
        now = (now.join(logs[a], [a, "value"], "left") if a in logs else now.withColumn(f"n_{a}", F.lit(0))).crossJoin(F.broadcast(kinds))
        score = score + F.log((F.coalesce(f"n_{a}", F.lit(0)) + smooth) / (F.col("n") + smooth * F.col(f"k_{a}")))
    return now.select("tid", "value", score.alias("score"))


def strongest(df: DataFrame, given: list[str], attr: str, smooth: float = 1.0, rows: DataFrame | None = None) -> DataFrame:
    """(tid, value): the strongest of all candidates of each row, of equals the smallest, without a list of all of them.

    Values seen with the first given value, which should tell much, are listed for each row. Others score by the rest of the row alone, so the best
    of them is found once for each combination of the rest; if it was seen with the first value too, it is listed and scores higher there.
    """
    rows = (df if rows is None else rows).select("tid", *given)
    rest = given[1:]
    out = candidate_scores(df, given, attr, smooth, rows, given[:1])
    if rest:
        # one id for each combination of the rest; its best value goes to all rows that have it
        kinds = cut_lineage(rows.select(*rest).distinct().withColumn("__k", F.xxhash64(*(x for a in rest for x in (F.col(a).isNull(), F.col(a).cast("string"))))))
        scored = candidate_scores(df, given, attr, smooth, kinds.withColumnRenamed("__k", "tid"), rest)
        best = scored.groupBy("tid").agg(F.min(ranked(F.col("score"), F.col("value"))).alias("b"))
        same = [F.col(f"r.{a}").eqNullSafe(F.col(f"k.{a}")) for a in rest]
        mine = rows.alias("r").join(F.broadcast(kinds.join(best.withColumnRenamed("tid", "__k"), "__k")).alias("k"), reduce(Column.__and__, same))
        out = out.unionByName(mine.select("r.tid", F.col("b.value").alias("value"), (-F.col("b.s")).alias("score")))
    return out.groupBy("tid").agg(F.min(ranked(F.col("score"), F.col("value"))).alias("b")).select("tid", F.col("b.value").alias("value"))


def ranked(score: Column, value: Column) -> Column:
    """A struct that is least for the best score, of equals (but for rounding) for the smallest value."""
    return F.struct((-F.round(score, 9)).alias("s"), value.alias("value"))


def predict(strength: DataFrame, least: float = 0.0) -> DataFrame:
    """(tid, value): the strongest candidate, of equals the smallest; none below `least`."""
    w = Window.partitionBy("tid").orderBy(F.desc("strength"), "value")
    return strength.withColumn("__r", F.row_number().over(w)).where((F.col("__r") == 1) & (F.col("strength") >= least)).select("tid", "value", "strength")
