import random
import re
from itertools import combinations

from hybridclean import models
from pyspark.sql import functions as F


def rows(spark):
    # 1,100 sets that share every band, a pair of near copies, and one without words
    data = [(i, ["a", "b", "c", "d", "e", "f", "g", "h", "i"]) for i in range(1100)] + [(2000, ["p", "q", "r", "s", "t"]), (2001, ["p", "q", "r", "s", "t", "u"]), (2002, [])]
    return models.banded(spark.createDataFrame(data, "id bigint, ws array<string>"), "id", "ws")


def test_candidates_of_large_blocks_are_counted(spark):
    r = rows(spark)
    small = {x.id: set(x.bands) for x in r.where("id >= 2000").collect()}
    assert small.keys() == {2000, 2001}
    assert models.count_candidates(r, "id").first()[0] == 1100 * 1099 // 2 + bool(small[2000] & small[2001])


def test_similar_sets_of_large_blocks(spark):
    found = models.similar_sets(rows(spark), "id", "ws", 0.8, "bands")
    assert found.where("a < 2000").count() == 1100 * 1099 // 2
    assert [(r.a, r.b, round(r.score, 6)) for r in found.where("b >= 2000").collect()] == [(2000, 2001, 0.833333)]
    assert found.where(F.arrays_overlap("x_bands", "y_bands")).count() >= 1100 * 1099 // 2


def test_candidates_file_no_whole_bands(spark):
    """Rows went to their blocks with all bands as text."""
    plan = models.count_candidates(rows(spark), "id")._jdf.queryExecution().optimizedPlan().toString()
    assert "AS x#" in plan and not re.search(r"bands#\d+ AS [xy]#", plan)


def test_similar_sets_against_brute_force(spark, monkeypatch):
    """The order of words comes from counts of a few buckets; words are not ranked by a shuffle of them all, and only sets of pairs are sent."""
    rng = random.Random(2)
    sets = [rng.sample([f"w{i}" for i in range(30)] + ["ä", "-"], rng.randrange(1, 20)) for _ in range(80)]
    sets += [[w for w in s if rng.random() < 0.9] + [f"only{i}"] * (i % 2) for i, s in enumerate(sets)]
    df = spark.createDataFrame(list(enumerate(sets)), "id bigint, ws array<string>")
    want = {(a, b): round(len(x & y) / len(x | y), 9) for (a, x), (b, y) in combinations([(i, set(s)) for i, s in enumerate(sets) if s], 2) if len(x & y) / len(x | y) >= 0.8}
    for buckets in (1 << 4, 1 << 21):
        monkeypatch.setattr(models, "BUCKETS", buckets)
        found = models.similar_sets(df, "id", "ws", 0.8)
        assert {(r.a, r.b): round(r.score, 9) for r in found.collect()} == want and len(want) > 10
    monkeypatch.setattr(models, "CARRIED", 1)
    monkeypatch.setattr(models, "verified", lambda *a, f=models.verified: passes.append(a) or f(*a))
    more, passes = df.where("id % 2 = 0 or id < 80"), []
    many = more.unionByName(more.withColumn("id", F.col("id") + 1000)).unionByName(more.withColumn("id", F.col("id") + 2000)).unionByName(more.withColumn("id", F.col("id") + 3000)).unionByName(more.withColumn("id", F.col("id") + 4000))
    again = models.similar_sets(many, "id", "ws", 0.8)
    assert len(passes) > 1 and {(r.a, r.b): round(r.score, 9) for r in again.where("b < 1000").collect()} == {k: v for k, v in want.items() if all(i < 80 or i % 2 == 0 for i in k)}
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Window" not in plan and "LeftSemi" in plan
