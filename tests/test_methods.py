import itertools
import random

import duckdb
import pytest

from hybridclean.closure import entity_closure
from hybridclean.discover import Config, Counts, Mined, PreferenceModel, discover, discover_groups, evidence, minimal_covers, predicate_space, search
from hybridclean.operators.relational import as_of_join, range_join
from hybridclean.temporal import close_orders, order_conflicts
from hybridclean.workloads.correction import chain
from hybridclean.chase import FixState, chase


def test_entity_closure(spark):
    rng = random.Random(1)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)] + [(None, 3), (5, 5)]
    parent = list(range(60))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        if a is not None and find(a) != find(b):
            parent[max(find(a), find(b))] = min(find(a), find(b))
    got = {r.node: r.rep for r in entity_closure(spark.createDataFrame(edges, "src bigint, dst bigint")).collect()}
    assert got == {x: find(x) for x in {y for e in edges if e[0] is not None and e[0] != e[1] for y in e}}
    assert entity_closure(spark.createDataFrame([], "src bigint, dst bigint")).count() == 0


def test_orders(spark):
    p = spark.createDataFrame([(1, 2, False), (2, 3, True), (3, 4, False)], "lo bigint, hi bigint, strict boolean")
    assert {tuple(r) for r in close_orders(p).collect()} == {(1, 2, False), (2, 3, True), (3, 4, False), (1, 3, True), (2, 4, True), (1, 4, True)}
    q = p.union(spark.createDataFrame([(3, 2, False), (2, 1, False)], p.schema))
    assert [tuple(r) for r in order_conflicts(q).collect()] == [(2, 3)]


def table(spark, n=40):
    rng = random.Random(2)
    data = [(i, "xyz"[i % 3], "uv"[i % 3 == 0], rng.choice("pq"), None if i % 9 == 0 else "kl"[i % 2]) for i in range(n)]
    return data, spark.createDataFrame(data, "tid bigint, a string, b string, c string, d string")


def test_discovery_is_complete(spark):
    data, df = table(spark)
    space = predicate_space(df, ["a", "b", "c", "d"])
    found = {m.key() for m in discover(df, "r", space, Config(confidence=0.95))}

    def conf(body, head):
        n = [(s, t) for s, t in itertools.permutations(data, 2) if all(s[i] is not None and s[i] == t[i] for i in body)]
        both = sum(s[head] is not None and s[head] == t[head] for s, t in n)
        return (both / len(n) if n else 0), both

    want = set()
    for head in range(1, 5):
        for size in (1, 2, 3):
            for body in itertools.combinations([i for i in range(1, 5) if i != head], size):
                c, both = conf(body, head)
                if both and c >= 0.95 and not any(conf(b, head)[0] >= 0.95 for k in range(1, size) for b in itertools.combinations(body, k)):
                    want.add((tuple("_abcd"[i] for i in body), "_abcd"[head]))
    assert found == want
    groups = {m.key() for m in discover_groups(df, "r", ["a", "b", "c"], Config(confidence=0.95))}
    assert groups == {k for k in want if "d" not in (*k[0], k[1])}


def test_evidence_and_covers(spark):
    _, df = table(spark, 12)
    space = predicate_space(df, ["a", "b"])
    assert sum(r.n for r in evidence(df, space).collect()) == 12 * 11
    masks = [0b01, 0b10, 0b00]
    covers = minimal_covers(masks, 2)
    assert covers == [frozenset({0, 1})]
    assert list(search(Counts([(0b11, 5), (0b01, 1)], 6), space, Config(confidence=0.8)))


def test_preference_model(spark):
    _, df = table(spark)
    rules = discover(df, "r", predicate_space(df, ["a", "b"]), Config(confidence=0.1))
    good, bad = rules[0], Mined(rules[0].rule, 1e-8, 0.0)
    model = PreferenceModel().partial_fit([(good, 1), (bad, 0)])
    assert model.score(good) > model.score(bad)


def test_joins(spark):
    p = spark.createDataFrame([(i, float(i)) for i in range(20)], "i int, x double")
    r = spark.createDataFrame([(0, 2.5, 7.0), (1, 6.0, 6.0)], "r int, lo double, hi double")
    assert {(t.i, t.r) for t in range_join(p, r, "x", "lo", "hi", 3.0).collect()} == {(i, 0) for i in range(3, 8)} | {(6, 1)}
    left = spark.createDataFrame([("a", 5), ("a", 1), ("b", 9)], "k string, t int")
    right = spark.createDataFrame([("a", 2, 20), ("a", 5, 50)], "k string, u int, v int")
    assert {(x.k, x.t, x.v) for x in as_of_join(left, right, "k", "t", "u", "v").collect()} == {("a", 5, 50), ("a", 1, None), ("b", 9, None)}


def test_chase_needs_truth(spark):
    from tests.conftest import SMALL

    db, rules, truth = chain(spark, SMALL)
    got = chase(db, rules[:2], FixState(truth.cells.where("false"), truth.same, truth.orders, truth.rejected))
    assert got.state.cells.count() == 0 and got.state.same.count() == 0


@pytest.mark.parametrize("name", ["chase_demo", "chase_resolve_td", "chase_resolve_mi"])
def test_chain_queries_follow_the_given_table(spark, tmp_path, name):
    from hybridclean import catalog, library  # noqa: F401

    spark.createDataFrame([(7, "Supplier#7"), (9, "Supplier#9"), (11, "Supplier#11"), (12, "Supplier#12")], "s_suppkey bigint, s_name string").coalesce(1).write.parquet(f"{tmp_path}/supplier.parquet")
    with duckdb.connect() as con:
        con.execute(f"create view supplier as select * from '{tmp_path}/supplier.parquet/*.parquet'")
        wanted = con.execute(catalog.ORACLE[name]).fetchall()
    assert sorted(map(tuple, catalog.QUERIES[name](spark, str(tmp_path)).collect())) == sorted(wanted)
    assert {r[1] // 10 if name != "chase_resolve_mi" else r[1] for r in wanted} == {7, 9, 11, 12}


def test_evidence_and_full_rules_on_the_whole_table(spark):
    from hybridclean import catalog, library  # noqa: F401
    from tests.conftest import SMALL
    from hybridclean.fixtures import fixture

    attrs = ["nation", "region", "segment", "status"]
    p = fixture(spark, SMALL, "person_v")
    rows = [tuple(r) for r in p.select(*attrs).collect()]
    wanted = {}
    for i, t in enumerate(rows):
        for j, s in enumerate(rows):
            if i != j:
                mask = sum(1 << k for k in range(4) if t[k] is not None and t[k] == s[k])
                wanted[mask] = wanted.get(mask, 0) + 1
    assert {r.mask: r.n for r in evidence(p, predicate_space(p, attrs)).collect()} == wanted
    both, body, total = (sum(n for m, n in wanted.items() if m & bits == bits) for bits in (3, 1, 0))
    found = {r.rule: r for r in catalog.QUERIES["disc_rules_topk"](spark, SMALL).collect()}
    assert found and all(any(abs(r.support - sum(n for m, n in wanted.items() if m & b == b) / total) < 1e-12 for b in range(16)) for r in found.values())
    assert 0 < both <= body <= total == len(rows) * (len(rows) - 1)
