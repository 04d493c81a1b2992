from itertools import combinations

from hybridclean import temporal


def test_chains_are_closed_without_storing_pairs(spark, monkeypatch):
    chains = [list(range(0, 40)), list(range(100, 103)), [200, 7000]]
    steps = [(a, b, a % 3 == 1) for c in chains for a, b in zip(c, c[1:], strict=False)]
    kept, cut = [], temporal.cut_lineage
    monkeypatch.setattr(temporal, "cut_lineage", lambda df: kept.append(cut(df)) or kept[-1])
    got = {tuple(r) for r in temporal.close_orders(spark.createDataFrame(steps, "lo bigint, hi bigint, strict boolean")).collect()}
    assert got == {(a, b, any(x % 3 == 1 for x in c if a <= x < b)) for c in chains for a, b in combinations(c, 2)}
    assert max(df.count() for df in kept) <= 45


def test_rings_and_forks_are_closed_as_before(spark):
    ring = spark.createDataFrame([(1, 2, False), (2, 3, True), (3, 1, False)], "lo bigint, hi bigint, strict boolean")
    assert {(r.lo, r.hi) for r in temporal.close_orders(ring).collect()} == {(a, b) for a in (1, 2, 3) for b in (1, 2, 3) if a != b}
    fork = spark.createDataFrame([(1, 2, False), (1, 3, True), (2, 4, False)], "lo bigint, hi bigint, strict boolean")
    assert {tuple(r) for r in temporal.close_orders(fork).collect()} == {(1, 2, False), (1, 3, True), (2, 4, False), (1, 4, False)}
