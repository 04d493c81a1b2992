"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams.

n-grams of one to three lower-cased code points are hashed into `BUCKETS` places. Document frequencies are counted
over all rows that may be learned from. Weights are trained on the driver with follow-the-regularised-leader
(per-coordinate rates, L1 and L2 penalties) on a bounded sample of these rows: at most about `PER_LANGUAGE`
rows of each of the `LANGUAGES` commonest labels, chosen by a hash of the id, of which the executors send sparse counts, not texts. A temperature
fitted on a fifth of the sample calibrates the probabilities. A text's TF is its n-gram counts over their number.

Defined results: null texts and texts without a letter are `und` with score 0; so is everything if no row can be
learned from; a row with a null id is not held out and not learned from; repeated rows are scored alike;
whole texts are scored in parts of bounded size; an empty table gives an empty one; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import table
from .batches import chunks

BUCKETS, PER_LANGUAGE, EPOCHS, SCALE = 1 << 16, 1000, 3, 30.0
ALPHA, BETA, L1, L2 = 0.3, 1.0, 0.02, 0.01
UNKNOWN = "und"
#: Languages learned at most: the most frequent labels, of equal ones the first by name.
LANGUAGES = 512
#: Odd multipliers that mix the code points of an n-gram.
MIX = (0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D)


def grams(text: str) -> np.ndarray:
    """Buckets of all n-grams of the text, in any order."""
    p = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    one = p * np.uint32(MIX[0])
    parts = [one]
    if len(p) > 1:
        parts.append((one[:-1] ^ (p[1:] + np.uint32(7))) * np.uint32(MIX[1]))
    if len(p) > 2:
        parts.append((parts[1][:-1] ^ (p[2:] + np.uint32(13))) * np.uint32(MIX[2]))
    return (np.concatenate(parts) >> np.uint32(16)).astype(np.intp)


def hash_below(cap: int, rows: int) -> int:
    """The 64-bit hash up to which about `cap` of so many rows lie, however many they are."""
    return min((1 << 63) - 1, -(1 << 63) + (cap << 64) // rows)


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


def held_out(id: str) -> Column:
    """The rows kept for testing: crc32 of the id's text is 2 modulo 4."""
    return F.coalesce(F.crc32(F.col(id).cast("string")) % 4 == 2, F.lit(False))


def document_frequencies(docs: DataFrame, text: str = "text") -> tuple[np.ndarray, int]:
    """In how many texts each bucket occurs, and the number of texts; partial counts combine in the shuffle."""

    def run(batches):
        df, seen, n = np.zeros(BUCKETS, np.int64), np.zeros(BUCKETS, bool), 0
        for batch in batches:
            for _, texts in chunks(batch, text):
                for t in texts:
                    seen[:] = False
                    seen[grams(t)] = True
                    df += seen
                    n += 1
        some = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(some, -1)), pa.array(np.append(df[some], n))], names=["bucket", "n"])

    found = docs.select(text).mapInArrow(run, "bucket bigint, n bigint").groupBy("bucket").agg(F.sum("n").alias("n")).toPandas()
    df = np.zeros(BUCKETS + 1, np.int64)
    df[found["bucket"].to_numpy()] = found["n"].to_numpy()
    return df[:-1], int(df[-1])


def sample_counts(docs: DataFrame, id: str, text: str, label: str, cap: int):
    """(label, id, buckets, counts) of at most about `cap` rows of each label."""
    rows = docs.groupBy(label).count().orderBy(F.desc("count"), label).limit(LANGUAGES).collect()
    if not rows:
        return []
    share = F.create_map(*[x for r in rows for x in (F.lit(r[0]), F.lit(hash_below(cap, r[1])))])
    chosen = docs.where(F.xxhash64(id) <= share[F.col(label)]).select(id, F.col(label).alias("label"), text)

    def run(batches):
        for batch in batches:
            for part, texts in chunks(batch, text):
                found = [np.unique(grams(t), return_counts=True) for t in texts]
                yield pa.RecordBatch.from_arrays(
                    [part.column("label"), part.column(id), pa.array([f[0].astype(np.int32) for f in found], pa.list_(pa.int32())), pa.array([f[1].astype(np.int32) for f in found], pa.list_(pa.int32()))],
                    names=["label", "id", "buckets", "counts"],
                )

    got = chosen.mapInArrow(run, f"label string, id {docs.schema[id].dataType.simpleString()}, buckets array<int>, counts array<int>").toArrow()
    out = []
    for b in got.to_batches():
        for i in range(len(b)):
            out.append((b.column("label")[i].as_py(), b.column("id")[i].as_py(), b.column("buckets")[i].values.to_numpy(), b.column("counts")[i].values.to_numpy()))
    return sorted(out, key=lambda r: (r[1], r[0]))


def softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(-1, keepdims=True))
    return e / e.sum(-1, keepdims=True)


def train(rows: list[tuple[np.ndarray, np.ndarray]], labels: np.ndarray, k: int, seed: int = 7) -> np.ndarray:
    """Weights (BUCKETS + 1 by k, the last row the bias) by follow-the-regularised-leader with an elastic net."""
    z, n = np.zeros((BUCKETS + 1, k)), np.zeros((BUCKETS + 1, k))

    def weights(z, n):
        return np.where(np.abs(z) <= L1, 0.0, -(z - np.sign(z) * L1) / ((BETA + np.sqrt(n)) / ALPHA + L2))

    rng = np.random.default_rng(seed)
    for _ in range(EPOCHS):
        for r in rng.permutation(len(rows)):
            at, x = rows[r]
            zs, ns = z[at], n[at]
            w = weights(zs, ns)
            error = softmax(x @ w)
            error[labels[r]] -= 1
            g = x[:, None] * error
            more = ns + g * g
            z[at] = zs + g - (np.sqrt(more) - np.sqrt(ns)) / ALPHA * w
            n[at] = more
    return weights(z, n)


def temperature(logits: np.ndarray, labels: np.ndarray) -> float:
    """The divisor of the logits that makes the labels likeliest, by a grid on a logarithmic scale."""
    if not len(labels):
        return 1.0
    grid = np.exp(np.linspace(np.log(0.1), np.log(10), 121))
    at = np.arange(len(labels))
    loss = [-np.log(softmax(logits / t)[at, labels] + 1e-12).mean() for t in grid]
    return float(grid[int(np.argmin(loss))])


def fit(docs: DataFrame, id: str = "doc_id", text: str = "text", label: str = "lang", cap: int = PER_LANGUAGE) -> dict:
    """languages and table (BUCKETS + 1 by languages): IDF, weights, scale and temperature in one product."""
    known = docs.where(F.col(label).isNotNull() & F.col(text).isNotNull() & F.col(id).isNotNull())
    rows = [r for r in sample_counts(known, id, text, label, cap) if len(r[2])]
    names = sorted({r[0] for r in rows})
    if not names:
        return {"languages": [], "table": np.zeros((BUCKETS + 1, 0), np.float32)}
    df, total = document_frequencies(known, text)
    idf = np.log((1 + total) / (1 + df)) + 0.1
    x = [(np.append(b, BUCKETS), np.append(SCALE * c / c.sum() * idf[b], 1.0)) for _, _, b, c in rows]
    y = np.array([names.index(r[0]) for r in rows])
    tests = np.array([i % 5 == 4 for i in range(len(rows))])
    w = train([x[i] for i in np.flatnonzero(~tests)], y[~tests], len(names))
    logits = np.array([x[i][1] @ w[x[i][0]] for i in np.flatnonzero(tests)]).reshape(-1, len(names))
    t = temperature(logits, y[tests])
    scaled = np.vstack([w[:-1] * idf[:, None] * SCALE, w[-1:]]) / t
    return {"languages": names, "table": scaled.astype(np.float32)}


def predict(docs: DataFrame, model: dict, id: str = "doc_id", text: str = "text", keep: list[str] | None = None, names_out: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """The kept columns (the id by default) with `lang_pred` and `score`, or as `names_out` has them."""
    keep = [id] if keep is None else keep
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        names, weights = shared.value["languages"], shared.value["table"]
        for batch in batches:
            for part, texts in chunks(batch, text):
                langs, scores = [], []
                for t in texts:
                    if not names or not has_letter(t):
                        langs.append(UNKNOWN)
                        scores.append(0.0)
                        continue
                    g = grams(t)
                    total = np.zeros(len(names))
                    for at in range(0, len(g), 1 << 18):
                        total += weights[g[at : at + (1 << 18)]].sum(0, dtype=np.float64)
                    p = softmax(total / len(g) + weights[-1])
                    langs.append(names[int(p.argmax())])
                    scores.append(float(p.max()))
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in keep), pa.array(langs, pa.string()), pa.array(scores, pa.float64())], names=[*keep, *names_out])

    read = docs.select(*dict.fromkeys([*keep, text]))
    ddl = ", ".join([*(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep), f"{names_out[0]} string", f"{names_out[1]} double"])
    return read.mapInArrow(run, ddl)


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = fit(docs.where(~held_out("doc_id")).select("doc_id", "text", "lang"))
    return predict(docs.select("doc_id", "text"), model).select("doc_id", held_out("doc_id").alias("held_out"), "lang_pred", "score")
