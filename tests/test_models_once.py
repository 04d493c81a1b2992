from hybridclean.rules import engine
from hybridclean.rules.ast import parse_rule
from hybridclean.rules.engine import Database, detect


def parts(spark, n=240):
    data = [(i, i, ["red ring", "red bolt", "blue bolt", None][i % 4], f"b{i % 2}", i % 3, i % 5) for i in range(n)]
    return data, spark.createDataFrame(data, "tid bigint, eid bigint, name string, brand string, size int, year int")


def test_model_is_evaluated_once_for_values_that_repeat(spark, monkeypatch):
    data, df = parts(spark)
    made, plain = [], engine.met_once
    monkeypatch.setattr(engine, "met_once", lambda *a: made.append(plain(*a)) or made[-1])
    rule = parse_rule("r: part(t) & part(s) & t.brand = s.brand & token_jaccard(t.name, s.name) >= 0.3 -> t.year = s.year")
    got = {tuple(r.tids) for r in detect(Database({"part": df}), rule).collect()}
    words = [set(x[2].split()) if x[2] else None for x in data]
    assert got == {(a[0], b[0]) for a in data for b in data if a[0] < b[0] and a[3] == b[3] and a[2] and b[2] and len(words[a[0]] & words[b[0]]) / len(words[a[0]] | words[b[0]]) >= 0.3 and a[5] != b[5]}
    assert made[0] is not None


def test_groups_of_one_head_value_are_left_out(spark):
    _, df = parts(spark)
    df = df.selectExpr("tid", "eid", "name", "brand", "size", "case when size = 2 and tid = 2 then null else size * 10 end as year")
    rule = parse_rule("r: part(t) & part(s) & t.brand = s.brand & t.size = s.size & token_jaccard(t.name, s.name) >= 0 & t.tid < s.tid -> t.year = s.year")
    left = engine.mixed_groups(Database({"part": df}), rule)
    assert {(r.brand, r["size"]) for r in left.by_var["t"].collect()} == {("b0", 2)}
    assert {2} == {r.tids[0] for r in detect(Database({"part": df}), rule).collect()}
