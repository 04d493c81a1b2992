import pytest
from pyspark.sql import functions as F

from hybridclean import discover, measures, models, quality, store
from hybridclean.rules.ast import from_fd, parse_rule
from hybridclean.rules.engine import Database, detect, detect_incremental, majority_fixes


def test_ring_moves_few_keys(spark):
    keys = spark.range(2000).select(F.col("id").alias("k"))
    nodes = ["a", "b", "c", "d"]
    moved = store.remap_fraction(keys, "k", nodes, [*nodes, "e"]).first()["moved"]
    assert 0.1 < moved < 0.35
    assert store.ring_assign(keys.where("false"), "k", nodes).count() == 0


def test_directory_and_rule_store(spark, tmp_path):
    d = store.block_directory(spark.range(100).toDF("k"), "k", 4)
    assert sum(r["rows"] for r in d.collect()) == 100 and store.blocks_meeting(d, 10, 12).count() == 1
    rules = store.RuleStore(spark, str(tmp_path / "rules"))
    rules.save([discover.Mined(from_fd("f", "r", ["a"], "b"), 0.1, 0.9)], 1)
    assert rules.last_level() == 1 and rules.load()[0][0] == from_fd("f", "r", ["a"], "b")


def test_updates_give_the_violations_of_the_whole(spark):
    rule = parse_rule("r: t(x) & t(y) & x.a = y.a -> x.b = y.b")
    old = spark.createDataFrame([(1, 1, "p"), (2, 1, "q"), (3, 2, "p"), (4, 2, "p")], "tid bigint, a int, b string")
    new = spark.createDataFrame([(4, 2, "q"), (5, 1, "p")], old.schema)
    gone = old.where("tid = 2")

    def pairs(df):
        return {tuple(r.tids) for r in detect(Database({"t": df}), rule).collect()}

    after = old.where("tid not in (2, 4)").unionByName(new)
    found = detect_incremental(Database({"t": old}), rule, {"t": new}, {"t": gone}).collect()
    plus, minus = ({tuple(r.tids) for r in found if r.sign == s} for s in "+-")
    assert (pairs(old) - minus) | plus == pairs(after)


def test_majority_has_no_value_for_ties(spark):
    df = spark.createDataFrame([(1, "x", "a"), (2, "x", "a"), (3, "x", "b"), (4, "x", None), (5, "y", "a"), (6, "y", "b"), (7, None, "z")], "tid bigint, g string, v string")
    assert {(r.tid, r.value) for r in majority_fixes(df, ["g"], "v").collect()} == {(3, "a"), (4, "a")}


def test_checks_count_nulls_and_repeats(spark):
    df = spark.createDataFrame([(1, "a"), (1, None), (2, "b")], "k int, v string")
    got = {(r.attr, r.dimension): (r.good, r["rows"]) for r in quality.assess(df, [quality.null_check("v"), quality.UniqueCheck("k"), quality.RefCheck("v", df.select("v").limit(1))]).collect()}
    assert got[("v", "completeness")] == (2, 3) and got[("k", "validity")] == (1, 3)


def test_measures(spark):
    found, truth = (spark.createDataFrame([(i,) for i in x], "tid int") for x in ([1, 2, 3], [2, 3, 4, 5]))
    r = measures.prf(found, truth, ["tid"]).first()
    assert (r.found, r.wrong, r.hit, r.precision, r.recall) == (3, 4, 2, 0.666667, 0.5)
    assert measures.prf(found.where("false"), truth.where("false"), ["tid"]).first().f1 is None
    assert measures.speedup({1: 8.0, 2: 4.0, 4: 2.5}) == {1: 1.0, 2: 2.0, 4: 3.2}


def test_group_search_equals_evidence_search(spark):
    df = spark.createDataFrame([(i, i % 3, i % 6, None if i % 7 == 0 else i % 2, i % 4) for i in range(60)], "tid bigint, a int, b int, c int, d int")
    attrs, cfg = ["a", "b", "c", "d"], discover.Config(confidence=0.95, longest=2)
    by_groups = {m.key() for m in discover.discover_groups(df, "r", attrs, cfg)}
    by_pairs = {m.key() for m in discover.discover(df, "r", discover.predicate_space(df, attrs), cfg)}
    assert {(tuple(b), h) for b, h in by_groups if h != "c" and "c" not in b} == {(tuple(b), h) for b, h in by_pairs if h != "c" and "c" not in b} and by_groups


def test_blocks_that_tell_nothing_apart_are_refused(spark):
    rows = spark.range(models.LARGEST_BLOCK + 1).select("id", F.lit("same").alias("block"))
    with pytest.raises(ValueError):
        models.candidate_pairs(rows, "id")
    assert models.label_vote(spark.createDataFrame([(1, 1), (1, 0), (2, 1)], "tid int, label int")).collect()[0].tid == 2


def test_short_plans_are_put_back_even_after_an_error(spark):
    from hybridclean.session import SHORT_PLANS, short_plans

    before = {k: spark.conf.get(k) for k in SHORT_PLANS}
    try:
        with short_plans(spark):
            assert {k: spark.conf.get(k) for k in SHORT_PLANS} == SHORT_PLANS
            raise ValueError
    except ValueError:
        pass
    assert {k: spark.conf.get(k) for k in SHORT_PLANS} == before
