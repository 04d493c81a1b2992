from hybridclean.exec.hypercube import choose_shares, dealt_to_cells, hypercube_join, pack_units


def test_each_valuation_meets_once(spark):
    r = spark.createDataFrame([(i, i % 3) for i in range(30)], "a int, b int")
    s = spark.createDataFrame([(i % 3, i) for i in range(12)], "b int, c int")
    t = spark.createDataFrame([(i, i + 1) for i in range(30)], "c int, a int")
    shares = {"a": 2, "b": 3, "c": 2}
    got = hypercube_join([(r, {"a": "a", "b": "b"}), (s, {"b": "b", "c": "c"}), (t, {"c": "c", "a": "a"})], shares).select("a", "b", "c")
    want = r.join(s, "b").join(t, ["a", "c"]).select("a", "b", "c")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    assert dealt_to_cells(r, {"a": "a", "b": "b"}, shares).count() == 30 * 2


def test_shares_and_packing():
    shares = choose_shares({"r": 100, "s": 1}, {"r": ["x"], "s": ["y"]}, 8)
    assert shares["x"] > shares["y"]
    packed = pack_units({1: 5, 2: 4, 3: 3, 4: 2}, 2)
    assert sorted(map(sum, [[{1: 5, 2: 4, 3: 3, 4: 2}[u] for u in w] for w in packed])) == [7, 7]
