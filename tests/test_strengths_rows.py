import random

from pyspark.sql import Window
from pyspark.sql import functions as F

from hybridclean.graph import candidate_scores, strengths, strongest
from hybridclean.workloads.temporal_graph import predicted_nets


def test_strengths_of_some_rows_are_those_of_all(spark):
    df = spark.createDataFrame([(i, f"g{i % 4}", None if i % 7 == 0 else i % 5) for i in range(60)], "tid bigint, g string, v int")
    some = df.where("v is null")
    whole = strengths(df, ["g"], "v").join(some.select("tid"), "tid").select("tid", "value", "strength")
    part = strengths(df, ["g"], "v", rows=some)
    assert sorted(map(tuple, part.collect())) == sorted(map(tuple, whole.collect())) and part.agg(F.count_distinct("tid")).first()[0] == 9


def test_strongest_is_that_of_all_candidates(spark):
    rng = random.Random(4)
    draw = lambda k, n: None if rng.random() < 0.1 else f"{k}{rng.randrange(n)}"
    df = spark.createDataFrame([(i, draw("c", 25), draw("t", 3), draw("u", 2), None if i % 4 == 0 else rng.randrange(12)) for i in range(240)], "tid bigint, com string, tax string, u string, v int")
    gaps = df.where("v is null")
    for given in (["com", "tax"], ["com", "tax", "u"], ["com"]):
        w = Window.partitionBy("tid").orderBy(F.desc(F.round("score", 9)), "value")
        every = candidate_scores(df, given, "v", 1.0, gaps.select("tid", *given), given).withColumn("r", F.row_number().over(w)).where("r = 1").select("tid", "value")
        got = strongest(df, given, "v", rows=gaps)
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, every.collect())) and got.count() > 50


def test_net_is_predicted_from_tax_too(spark):
    data = [(1, "a", 2, 10), (2, "a", 3, 20), (3, "b", 3, 20), (4, "a", 3, None), (5, "new", 2, None), (6, "a", 2, None)]
    t = spark.createDataFrame(data, "tid bigint, com string, tax_pct bigint, net bigint")
    assert {r.tid: r.value for r in predicted_nets(t).collect()} == {4: 20, 5: 10, 6: 10}
