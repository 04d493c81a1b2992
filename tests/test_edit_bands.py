import random

from pyspark.sql import functions as F

from hybridclean.rules.ast import Model
from hybridclean.rules.engine import condition


def test_edit_in_a_band_is_the_model(spark):
    rng = random.Random(3)
    pairs = [("", ""), ("", "a"), (None, "a"), ("abcdefghij", "abcdefghiX")]
    for _ in range(300):
        a = "".join(rng.choice("abc") for _ in range(rng.randrange(31)))
        b = list(a)
        for _ in range(rng.randrange(6)):
            b[rng.randrange(len(b) + 1) : rng.randrange(len(b) + 1)] = rng.choice("abc")
        pairs.append((a, "".join(b)))
    df = spark.createDataFrame(pairs, "t__x string, s__x string")
    for t in (0.5, 0.7, 0.8, 0.9, 1.0):
        told = condition(Model("edit", "t", "x", "s", "x", ">=", t))
        plain = F.expr(f"(1 - levenshtein(t__x, s__x) / cast(greatest(length(t__x), length(s__x), 1) as double)) >= {t}D")
        assert df.where(~told.eqNullSafe(plain)).count() == 0
    assert "CASE WHEN" in df.select(told)._jdf.queryExecution().analyzed().toString().upper()
