import pytest

from hybridclean.rules.ast import Cmp, Const, HybridRule, Rel, RuleError, check_rule, format_rule, from_cfd, from_dc, from_fd, from_md, parse_rule
from hybridclean.rules.engine import Database, detect, fd_shape, rule_stats, satisfies, to_sql
from hybridclean.workloads.correction import CHAIN_RULES
from hybridclean.workloads.rules import PHI


def test_text_and_json_round_trip():
    for rule in [*PHI.values(), *map(parse_rule, CHAIN_RULES)]:
        assert parse_rule(format_rule(rule)) == rule
        assert HybridRule.from_json(rule.to_json()) == rule


def test_check_rule():
    schemas = {"r": {"tid": "bigint", "a": "string", "n": "int"}, "q": {"tid": "bigint", "a": "string"}}
    check_rule(from_fd("f", "r", ["a"], "n"), schemas)
    for text in ("x: r(t) -> s.a = 'x'", "x: r(t) & q(s) -> t.n = s.a", "x: r(t) -> t.z = 'x'", "x: r(t) & r(s) & t.a = s.a -> t.n = 'x'", "x: r(t) & q(s) -> upto[a](t, s)", "x: r(t) & vertex(v) -> t.a = value(v.p)"):
        with pytest.raises(RuleError):
            check_rule(parse_rule(text), schemas)


def rows(spark, data):
    return Database({"r": spark.createDataFrame(data, "tid bigint, eid bigint, a string, b string")})


def test_counts_agree_with_pairs_and_nulls_are_left_out(spark):
    db = rows(spark, [(1, 1, "x", "p"), (2, 1, "x", "q"), (3, 2, "x", None), (4, 3, None, "p"), (5, 4, "y", "p"), (6, 4, "y", "p")])
    fd = from_fd("f", "r", ["a"], "b")
    assert fd_shape(fd)
    assert tuple(rule_stats(db, fd).first())[1:] == (4, 2)
    found = {(tuple(r.tids), r.kind) for r in detect(db, fd).collect()}
    assert found == {((1, 2), "conflict"), ((1, 3), "missing"), ((2, 3), "missing")}
    assert not satisfies(db, [fd])
    assert satisfies(db, [from_cfd("c", "r", {"a": "y"}, "b", "p")])


def test_empty_relation(spark):
    db = Database({"r": spark.createDataFrame([], "tid bigint, eid bigint, a string, b string")})
    assert detect(db, from_fd("f", "r", ["a"], "b")).count() == 0
    assert tuple(rule_stats(db, from_fd("f", "r", ["a"], "b")).first())[1:] == (0, 0)


def test_special_cases():
    dc = from_dc("d", [Rel("r", "t")], [Const("t", "a", "=", "x"), Cmp("t", "a", "<", "t", "b")])
    assert dc.head == Cmp("t", "a", ">=", "t", "b")
    assert from_md("m", "r", "edit", "a", 0.8).uses_model()
    assert "t.tid < s.tid" in to_sql(from_fd("f", "r", ["a"], "b"))
