"""Quality classifier: random-indexing word vectors pooled per document, then a two-layer network in numpy.

A text becomes a row of word numbers: letter runs (hashed, case folded, preceded by a mark of their case and of
immediate repetition), digit runs and runs of one symbol. Each number has a sparse ternary index vector. A word's vector
is the sum of its own and its neighbours' index vectors over all documents, counted in Arrow batches, combined in the
shuffle, and scaled to unit length. A document's features are the mean of its word vectors and the
extremes of the means over stretches of `STRETCH` words. The network is trained on a bounded sample of labelled
rows (at most about `SAMPLE`, chosen by a hash of the id); a temperature fitted on a fifth of it calibrates the probabilities.

Defined results: null and empty texts get the score of a zero vector; a row with a null id is not held out;
if no row is labelled every score is 0.5; of several labels of one id the least counts; repeated rows are scored
alike; whole texts are read, in parts of bounded size; an empty table gives an empty one; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import table
from .batches import chunks
from .language_id import hash_below, held_out

VOCABULARY, DIMENSIONS, NONZERO, WINDOW, STRETCH = 1 << 14, 32, 4, 2, 64
SAMPLE, HIDDEN, EPOCHS, RATE, DECAY = 6000, 32, 120, 3e-3, 1e-4
THRESHOLD = 0.7
#: word numbers of the marks: all capitals, capital first, same word again
CAPITALS, CAPITAL, AGAIN = 0, 1, 2
MARKS = 3
_TABLES: dict = {}


def code_tables() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """By code point: kind (0 space, 1 letter, 2 digit, 3 other), folded code point, capital or not."""
    if "codes" not in _TABLES:
        kind, folded, capital = np.full(0x110000, 3, np.uint8), np.arange(0x110000, dtype=np.uint32), np.zeros(0x110000, bool)
        for i in range(0x110000):
            c = chr(i)
            if c.isalpha():
                kind[i] = 1
                low = c.lower()
                if low != c:
                    capital[i], folded[i] = True, ord(low[0])
            elif c.isspace():
                kind[i] = 0
            elif c.isdigit():
                kind[i] = 2
        _TABLES["codes"] = kind, folded, capital
    return _TABLES["codes"]


def word_numbers(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Word numbers of all texts in order, and the end of each text in them."""
    kind_of, folded, capital_of = code_tables()
    points = np.frombuffer(" ".join([*texts, ""]).encode("utf-32-le", "surrogatepass"), np.uint32)
    ends = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1)
    kind = kind_of[points]
    new = np.concatenate([[True], (kind[1:] != kind[:-1]) | ((kind[1:] == 3) & (points[1:] != points[:-1]))])
    new[ends[:-1]] = True
    starts = np.flatnonzero(new)
    starts = starts[kind[starts] > 0]
    if not len(starts):
        return np.zeros(0, np.int64), np.zeros(len(texts), np.int64)
    # spaces hang on to the run before them; they add nothing to its hash or its counts
    live = kind > 0
    origin = np.zeros(len(points), np.int64)
    origin[starts] = starts
    place = np.minimum(np.arange(len(points)) - np.maximum.accumulate(origin), 31)
    power = np.cumprod(np.full(32, 0x100000001B3, np.uint64))
    mixed = np.where(live, (folded[points].astype(np.uint64) + np.uint64(1)) * power[place], np.uint64(0))
    mixed[: starts[0]] = 0
    hashed = np.add.reduceat(mixed, starts)
    hashed ^= hashed >> np.uint64(29)
    hashed *= np.uint64(0xBF58476D1CE4E5B9)
    word = (hashed >> np.uint64(40)).astype(np.int64) % (VOCABULARY - MARKS) + MARKS
    upper = np.add.reduceat(capital_of[points] & live, starts, dtype=np.int64)
    size = np.add.reduceat(live, starts, dtype=np.int64)
    letters = kind[starts] == 1
    text_of = np.searchsorted(ends, starts, "right")
    again = np.zeros(len(starts), bool)
    spot = np.flatnonzero(letters)
    again[spot[1:]] = (hashed[spot[1:]] == hashed[spot[:-1]]) & (text_of[spot[1:]] == text_of[spot[:-1]])
    mark = np.where(again, AGAIN, np.where(letters & (upper == size) & (size > 1), CAPITALS, np.where(letters & capital_of[points[starts]], CAPITAL, -1)))
    both = np.stack([mark, word], 1).ravel()
    keep = both >= 0
    owner = np.repeat(text_of, 2)[keep]
    return both[keep], np.cumsum(np.bincount(owner, minlength=len(texts)))


def index_vectors() -> tuple[np.ndarray, np.ndarray]:
    """Places and signs of the nonzero entries of each word's index vector; from a fixed seed."""
    if "index" not in _TABLES:
        rng = np.random.default_rng(11)
        places = np.argsort(rng.random((VOCABULARY, DIMENSIONS)), 1)[:, :NONZERO]
        _TABLES["index"] = places, rng.choice([-1.0, 1.0], (VOCABULARY, NONZERO))
    return _TABLES["index"]


def add_contexts(total: np.ndarray, words: np.ndarray, ends: np.ndarray) -> None:
    """Add to each word's row the index vectors of itself and of its neighbours in the window."""
    places, signs = index_vectors()
    text = np.repeat(np.arange(len(ends)), np.diff(np.concatenate([[0], ends])))
    flat = total.ravel()
    for shift in range(WINDOW + 1):
        a, b = words[: len(words) - shift], words[shift:]
        inside = text[: len(words) - shift] == text[shift:]
        a, b = a[inside], b[inside]
        for to, of in ((a, b), (b, a)) if shift else ((a, b),):
            for j in range(NONZERO):
                flat += np.bincount(to * DIMENSIONS + places[of, j], signs[of, j], len(flat))


def word_vectors(docs: DataFrame, text: str = "text") -> np.ndarray:
    """Unit vectors of all words, from all rows; at most VOCABULARY rows reach the driver."""

    def run(batches):
        total = np.zeros((VOCABULARY, DIMENSIONS))
        for batch in batches:
            for _, texts in chunks(batch, text):
                words, ends = word_numbers(texts)
                if len(words):
                    add_contexts(total, words, ends)
        some = np.flatnonzero(total.any(1))
        sums = total[some].astype(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(some), *(pa.array(sums[:, j]) for j in range(DIMENSIONS))], names=["word", *(f"v{j}" for j in range(DIMENSIONS))])

    cols = [f"v{j}" for j in range(DIMENSIONS)]
    parts = docs.select(text).mapInArrow(run, "word bigint, " + ", ".join(f"{c} bigint" for c in cols))
    found = parts.groupBy("word").agg(*(F.sum(c).alias(c) for c in cols)).toPandas()
    out = np.zeros((VOCABULARY, DIMENSIONS), np.float32)
    sums = found[cols].to_numpy(np.float64)
    out[found["word"].to_numpy(np.int64)] = sums / np.maximum(np.linalg.norm(sums, axis=1, keepdims=True), 1e-9)
    return out


def pooled(texts: list[str], vectors: np.ndarray) -> np.ndarray:
    """Mean, greatest and least stretch mean of the word vectors of each text."""
    words, ends = word_numbers(texts)
    out = np.zeros((len(texts), 3 * DIMENSIONS), np.float32)
    starts = np.concatenate([[0], ends[:-1]])
    full = np.flatnonzero(ends > starts)
    if not len(full):
        return out
    counts = -(-(ends[full] - starts[full]) // STRETCH)
    first = np.repeat(starts[full] - np.concatenate([[0], np.cumsum(counts)[:-1]]) * STRETCH, counts) + np.arange(counts.sum()) * STRETCH
    sums = np.add.reduceat(vectors[words], first, axis=0)
    sizes = np.diff(np.append(first, len(words)))
    at = np.concatenate([[0], np.cumsum(counts)[:-1]])
    means = sums / sizes[:, None]
    out[full, :DIMENSIONS] = np.add.reduceat(sums, at, axis=0) / (ends[full] - starts[full])[:, None]
    out[full, DIMENSIONS : 2 * DIMENSIONS] = np.maximum.reduceat(means, at, axis=0)
    out[full, 2 * DIMENSIONS :] = np.minimum.reduceat(means, at, axis=0)
    return out


def features(docs: DataFrame, vectors, keep: list[str], text: str) -> DataFrame:
    def run(batches):
        for batch in batches:
            for part, texts in chunks(batch, text):
                x = pooled(texts, vectors.value)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in keep), pa.array(list(x), pa.list_(pa.float32()))], names=[*keep, "features"])

    return docs.select(*keep, text).mapInArrow(run, ", ".join([*(f"{c} {docs.schema[c].dataType.simpleString()}" for c in keep), "features array<float>"]))


def sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def train(x: np.ndarray, y: np.ndarray, seed: int = 5) -> dict:
    """A network of one hidden layer, by Adam on the log loss; a fifth of the rows sets its temperature."""
    mean, scale = x.mean(0), x.std(0) + 1e-6
    x = (x - mean) / scale
    test = np.arange(len(y)) % 5 == 4 if len(y) >= 50 else np.zeros(len(y), bool)
    rng = np.random.default_rng(seed)
    p = [rng.normal(0, (2 / x.shape[1]) ** 0.5, (x.shape[1], HIDDEN)), np.zeros(HIDDEN), rng.normal(0, HIDDEN**-0.5, HIDDEN), np.zeros(1)]
    m, v, step = [np.zeros_like(a) for a in p], [np.zeros_like(a) for a in p], 0
    rows = np.flatnonzero(~test)
    for _ in range(EPOCHS):
        for part in np.array_split(rng.permutation(rows), max(1, len(rows) // 128)):
            h = np.maximum(x[part] @ p[0] + p[1], 0)
            e = (sigmoid(h @ p[2] + p[3]) - y[part]) / len(part)
            back = np.outer(e, p[2]) * (h > 0)
            grads = [x[part].T @ back + DECAY * p[0], back.sum(0), h.T @ e + DECAY * p[2], e.sum(keepdims=True)]
            step += 1
            for i, g in enumerate(grads):
                m[i] = 0.9 * m[i] + 0.1 * g
                v[i] = 0.999 * v[i] + 0.001 * g * g
                p[i] = p[i] - RATE * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.999**step)) + 1e-8)
    logits = np.maximum(x[test] @ p[0] + p[1], 0) @ p[2] + p[3]
    grid = np.exp(np.linspace(np.log(0.2), np.log(20), 121))
    loss = [-np.log(np.where(y[test] == 1, sigmoid(logits / t), sigmoid(-logits / t)) + 1e-12).mean() if test.any() else (t - 1) ** 2 for t in grid]
    return {"mean": mean, "scale": scale, "layers": p, "temperature": float(grid[int(np.argmin(loss))])}


def scores(net: dict, x: np.ndarray) -> np.ndarray:
    p = net["layers"]
    return sigmoid((np.maximum((x - net["mean"]) / net["scale"] @ p[0] + p[1], 0) @ p[2] + p[3]) / net["temperature"])


def fit(docs: DataFrame, labels: DataFrame, id: str = "doc_id", text: str = "text", label: str = "quality", sample: int = SAMPLE) -> dict:
    """Word vectors from all rows of `docs`, the network from a bounded sample of `labels` (id, label)."""
    context = docs.sparkSession.sparkContext
    vectors = word_vectors(docs, text)
    known = labels.where(F.col(id).isNotNull() & F.col(label).isNotNull()).groupBy(id).agg(F.min(label).alias("label"))
    total = known.count()
    if not total:
        return {"vectors": vectors, "net": None}
    chosen = known.where(F.xxhash64(id) <= hash_below(sample, total))
    shared = context.broadcast(vectors)
    told = features(docs.join(F.broadcast(chosen), id), shared, [id, "label"], text).toPandas().sort_values([id])
    if not len(told):
        return {"vectors": vectors, "net": None}
    return {"vectors": vectors, "net": train(np.stack(told["features"].to_numpy()).astype(np.float64), told["label"].to_numpy(np.float64))}


def predict(docs: DataFrame, model: dict, id: str = "doc_id", text: str = "text") -> DataFrame:
    """(id, score) of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            for part, texts in chunks(batch, text):
                net = shared.value["net"]
                s = np.full(len(texts), 0.5) if net is None else scores(net, pooled(texts, shared.value["vectors"]).astype(np.float64))
                yield pa.RecordBatch.from_arrays([part.column(id), pa.array(s, pa.float64())], names=[id, "score"])

    return docs.select(id, text).mapInArrow(run, f"{id} {docs.schema[id].dataType.simpleString()}, score double")


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    labels = table(spark, sf_dir, "labels").select("doc_id", "quality")
    model = fit(docs, labels.where(~held_out("doc_id")))
    return predict(docs, model).select("doc_id", held_out("doc_id").alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
