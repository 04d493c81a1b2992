import itertools

import pytest
from pyspark.sql import functions as F

from hybridclean.chase import ORDERS, FixState, cells_of, chase, chase_incremental, init_truth
from hybridclean.rules.ast import Cmp, Const, DiffEntity, HybridRule, PathMatch, PathValue, Her, Predict, Rel, Vertex, parse_rule
from hybridclean.rules.engine import Database

ROWS = [(1, 1, 1, None, None, None), (2, 2, None, None, 1, None), (3, 3, None, None, None, 1)]
CLASH = ["r1: r(t) & t.a = 1 -> t.b = 'x'", "r2: r(t) & t.c = 1 -> t.b = 'y'", "r3: r(t) & t.d = 1 -> t.c = 1", "r4: r(t) & t.b = 'x' -> t.e = 'from x'"]


def table(spark, rows):
    return spark.createDataFrame(rows, "tid bigint, eid bigint, a int, b string, c int, d int, e string")


def facts(result):
    s = result.state
    return sorted((r.rel, r.tid, r.attr, r.value) for r in s.cells.collect()), sorted(map(tuple, s.orders.collect())), sorted(map(tuple, s.rejected.select("tid", "attr", "value").collect()))


def test_conflict_with_a_validated_cell_is_order_free(spark):
    df = table(spark, [(1, 1, 1, None, None, 1, None), (2, 2, 1, None, None, None, None)])
    db, rules = Database({"r": df}), [parse_rule(r) for r in CLASH]
    whole = init_truth(spark, cells_of(df, "r", ["a", "d"]))
    want = facts(chase(db, rules, whole))
    assert want[2] == [(1, "b", "x"), (1, "b", "y")] and ("r", 1, "b", "x") not in want[0] and ("r", 2, "e", "from x") in want[0] and ("r", 1, "e", "from x") not in want[0]
    for order in list(itertools.permutations(rules))[5::12]:
        assert facts(chase(db, list(order), whole)) == want
    for parts in (7,):
        assert facts(chase(Database({"r": df.repartition(parts)}), rules, FixState(whole.cells.repartition(parts), whole.same, whole.orders, whole.rejected))) == want
    assert facts(chase(db, rules, whole, variant="staged")) == want
    for late in ("attr = 'a'", "attr = 'd'"):
        first = chase(db, rules, FixState(whole.cells.where(f"not ({late})"), whole.same, whole.orders, whole.rejected))
        assert facts(chase_incremental(db, rules, first, whole.cells.where(late))) == want
    gone = chase_incremental(db, rules, chase(db, rules, whole), deleted=whole.cells.where("attr = 'd'"))
    assert ("r", 1, "b", "x") in facts(gone)[0]


def test_reviewer_settles_and_truth_wins(spark):
    df = table(spark, [(1, 1, 1, None, 1, None, None), (2, 2, 1, "z", None, None, None)])
    db, rules = Database({"r": df}), [parse_rule(r) for r in CLASH]
    truth = init_truth(spark, cells_of(df, "r", ["a", "b", "c"]))
    got = facts(chase(db, rules, truth, reviewer=lambda d: d.where("value = 'x'")))
    assert ("r", 1, "b", "x") in got[0] and ("r", 1, "e", "from x") in got[0] and ("r", 2, "b", "z") in got[0]


def test_orders_that_contradict(spark):
    df = table(spark, [(1, 1, 1, None, 2, None, None), (2, 1, 2, None, 1, None, None)])
    rules = [parse_rule("u: r(t) & r(s) & t.eid = s.eid & t.a < s.a -> before[b](t, s)"), parse_rule("v: r(t) & r(s) & t.eid = s.eid & t.c < s.c -> before[b](t, s)")]
    truth = init_truth(spark, cells_of(df, "r", ["a", "c"]))
    assert facts(chase(Database({"r": df}), rules, truth))[1] == []
    sure = spark.createDataFrame([("b", 1, 2, True, 0.9), ("b", 2, 1, True, 0.2)], ORDERS + ", confidence double")
    assert facts(chase(Database({"r": df}, ranked=sure), rules, truth))[1] == [("b", 1, 2, True)]


def test_extraction_and_prediction_heads(spark):
    df = table(spark, [(1, 1, 1, None, None, None, None), (2, 2, 1, None, None, None, None), (3, 3, 1, None, None, None, None)])
    t, path = Rel("r", "t"), ("IN",)
    take = HybridRule("mi_graph", (t, Vertex("x")), (Her("t", "x"), PathMatch("t", "b", "x", path)), PathValue("t", "b", "x", path))
    guess = HybridRule("mi_model", (t,), (Const("t", "a", "=", 1),), Predict("t", ("a",), "b"))
    db = Database({"r": df}, matches=spark.createDataFrame([(1, 10)], "tid bigint, vid bigint"), edges=spark.createDataFrame([(10, "IN", 20)], "src bigint, elabel string, dst bigint"))
    db.vertices = spark.createDataFrame([(20, "place")], "vid bigint, vlabel string")
    db.predictions = {"b": spark.createDataFrame([(1, "guess"), (2, "p"), (2, "q"), (3, "m"), (3, "n")], "tid bigint, value string")}
    db.strengths = {"b": spark.createDataFrame([(2, "p", 0.4), (2, "q", 0.6), (3, "m", 0.5), (3, "n", 0.5)], "tid bigint, value string, strength double")}
    truth = init_truth(spark, cells_of(df, "r", ["a"]))
    want = {(1, "place"), (2, "q"), (3, "m")}
    for rules in ([take, guess], [guess, take]):
        got = chase(db, rules, truth)
        assert {(r.tid, r.value) for r in got.state.cells.where("attr = 'b'").collect()} == want
    assert {(r.tid, r.value) for r in chase(db, [take, guess], truth, variant="no_models").state.cells.where("attr = 'b'").collect()} == set()
    assert got.explain("r", 1, "b")[0][4] == "place"


def test_entities_told_apart(spark):
    df = table(spark, [(1, 1, 1, "n", None, None, None), (2, 2, 1, "n", None, None, None), (3, 3, 2, "m", None, None, None), (4, 4, 2, "m", None, None, None)])
    same = parse_rule("s: r(t) & r(s) & t.b = s.b -> same(t, s)")
    diff = HybridRule("d", (Rel("r", "t"), Rel("r", "s")), (Cmp("t", "a", "=", "s", "a"), Const("t", "a", "=", 1)), DiffEntity("t", "s"))
    got = chase(Database({"r": df}), [same, diff], init_truth(spark, cells_of(df, "r", ["a", "b"])))
    assert {(r.a, r.b) for r in got.state.same.collect()} == {(3, 4)}


def test_no_silent_end(spark):
    df = table(spark, [(k, k, k, None, k + 1, None, None) for k in range(1, 9)])
    rule = parse_rule("w: r(t) & r(s) & t.c = s.a & t.b = 'on' -> s.b = 'on'")
    truth = init_truth(spark, cells_of(df, "r", ["a", "c"]).unionByName(cells_of(df.where("tid = 1").withColumn("b", F.lit("on")), "r", ["b"])))
    assert chase(Database({"r": df}), [rule], truth).state.cells.where("attr = 'b'").count() == 8
    with pytest.raises(RuntimeError):
        chase(Database({"r": df}), [rule], truth, max_rounds=3)
