import random

from hybridclean import graph
from hybridclean.catalog import QUERIES
from hybridclean.fixtures import fixture
from hybridclean import library  # noqa: F401
from tests.conftest import SMALL


def test_simulation_forms_no_pairs_of_a_common_token(spark):
    rows = spark.createDataFrame([(i, f"Supplier#{i}", "x") for i in range(300)] + [(300, "Suplier#5", "y"), (301, None, "y")], "tid bigint, name string, location string")
    vertices = spark.createDataFrame([(1000 + i, f"Supplier#{i}") for i in range(300)] + [(1, "y")], "vid bigint, vlabel string")
    edges = spark.createDataFrame([(1005, "LOCATED_IN", 1)], "src bigint, elabel string, dst bigint")
    scored, plain = [], graph.token_scores
    graph.token_scores = lambda met: scored.append(met) or plain(met)
    try:
        got = {r.tid: (r.vid, r.score) for r in graph.her_simulation(rows, "name", {"location": "LOCATED_IN"}, edges, vertices).collect()}
    finally:
        graph.token_scores = plain
    assert {k: v for k, v in got.items() if k < 300} == {i: (1000 + i, 0.5) for i in range(300)}
    # a third of the tokens and the place agree
    assert got.keys() == set(range(301)) and got[300][0] == 1005 and abs(got[300][1] - (0.5 * 0.333333 + 0.5)) < 1e-9
    assert sum(m.count() for m in scored) < 1000


def test_simulation_carries_matches_to_other_rows(spark):
    # the place of ten rows has another name than the vertex they all lead to; a misspelt row of that place matches only by them
    rows = spark.createDataFrame([(i, f"Supplier#{i}", "Deutschland") for i in range(10)] + [(50, "Suplier#20", "Deutschland"), (51, "Suplier#21", "Japan")], "tid bigint, name string, location string")
    vertices = spark.createDataFrame([(1000 + i, f"Supplier#{i}") for i in range(30)] + [(1, "GERMANY"), (2, "FRANCE")], "vid bigint, vlabel string")
    edges = spark.createDataFrame([(1000 + i, "LOCATED_IN", 2 if i == 21 else 1) for i in range(30)], "src bigint, elabel string, dst bigint")
    found = lambda n: {r.tid: (r.vid, round(r.score, 6)) for r in graph.her_simulation(rows, "name", {"location": "LOCATED_IN"}, edges, vertices, rounds=n).collect()}
    assert found(1) == {i: (1000 + i, 0.5) for i in range(10)}
    assert found(2) == {i: (1000 + i, round(0.5 + 0.5 * 10 / 11, 6)) for i in range(10)} | {50: (1020, round(0.5 * 0.333333 + 0.5 * 10 / 11, 6))}
    # the row found in the second round is a match of the third
    assert found(3)[50] == (1020, round(0.5 * 0.333333 + 0.5 * 11 / 12, 6))


def test_simulation_against_brute_force(spark):
    rng = random.Random(5)
    words, places, kinds = ["co", "ltd", "shop", "a", "b", "c", "d", "e"], ["P0", "P1", "P2"], ["K0", "K1"]
    name = lambda: " ".join(rng.sample(words, rng.randint(1, 4)))
    rows = [(i, name(), rng.choice([*places, None]), rng.choice([*kinds, None])) for i in range(60)]
    stores = [(100 + i, name()) for i in range(40)]
    labels = [(i, p) for i, p in enumerate(places)] + [(10 + i, k) for i, k in enumerate(kinds)]
    edges = [(v, "IN", rng.randrange(3)) for v, _ in stores] + [(v, "IN", rng.randrange(3)) for v, _ in stores[:9]] + [(v, "IS", 10 + rng.randrange(2)) for v, _ in stores if v % 4]
    told, want = dict(labels), {}
    for tid, n, place, kind in rows:
        for vid, m in stores:
            a, b = set(n.split()), set(m.split())
            score = len(a & b) / len(a | b)
            near = {(e, told[d]) for v, e, d in edges if v == vid}
            agree = (("IN", place) in near) / 2 + (("IS", kind) in near) / 2
            total = 0.5 * round(score, 6) + 0.5 * agree
            if score >= 0.25 and total >= 0.5:
                want[tid] = min(want.get(tid, (0, 0)), (-total, vid))
    v = spark.createDataFrame(stores, "vid bigint, vlabel string")
    given = spark.createDataFrame(rows, "tid bigint, name string, place string, kind string")
    every, e = v.unionByName(spark.createDataFrame(labels, "vid bigint, vlabel string")), spark.createDataFrame(edges, "src bigint, elabel string, dst bigint")
    got = graph.her_simulation(given, "name", {"place": "IN", "kind": "IS"}, e, every, rounds=1, targets=v).collect()
    assert {r.tid: (round(-r.score, 6), r.vid) for r in got} == {t: (round(s, 6), u) for t, (s, u) in want.items()}


def test_simulation_query_sees_neighbours(spark):
    got = {r.tid: r for r in QUERIES["her_simulation"](spark, SMALL).collect()}
    rows = {r.tid: r for r in fixture(spark, SMALL, "store_v").collect()}
    assert any("Suplier" in rows[t].name for t in got) and any(r.score > 0.9 for r in got.values())
