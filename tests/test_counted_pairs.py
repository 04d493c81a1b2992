from itertools import combinations

from hybridclean.workloads import rules


def distance_one(a, b):
    if a == b:
        return True
    shorter = {a[:i] + a[i + 1 :] for i in range(len(a))}, {b[:i] + b[i + 1 :] for i in range(len(b))}
    return abs(len(a) - len(b)) <= 1 and (a in shorter[1] or b in shorter[0] or any(len(a) == len(b) and a[:i] + a[i + 1 :] == b[:i] + b[i + 1 :] for i in range(len(a))))


def test_pairs_are_counted_by_value(spark):
    names = ["ab", "abc", "abd", "bc", "", "a", "xyz", "ab"]
    data = [(i // 1 if i != 9 else 8, i % 4, "n" if i % 3 else "m", names[i % 8]) for i in range(60)]
    df = spark.createDataFrame(data, "tid bigint, eid bigint, k string, name string")
    near = [(x, y) for x, y in combinations(data, 2) if x[0] != y[0] and x[2] == y[2] and distance_one(x[3], y[3])]
    assert tuple(rules.counted_pairs(df, ["k"], "name", ["eid"]).first()) == (len(near), sum(x[1] == y[1] for x, y in near))
