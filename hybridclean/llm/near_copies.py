"""Near copies of documents: tiled SimHash comparison, then exact shingle similarity.

Used where similarity, not a bit distance, is asked for. Distinct texts (by their words) are filed by the logarithm of
their number of shingles, for texts that differ more in it cannot be similar enough. Tiles of one class or two
neighbouring ones are compared by exclusive-or and bit counts, tile pairs whose population counts differ beyond the
radius being skipped. Pairs within the radius are weighed by a small MinHash sketch. In a first round a tile pair returns a
heaviest spanning forest of them and the `HEAVIEST` edges of each text, which are verified on the whole texts and join nearly
all copies. In a second round it returns every pair whose ends are still in different groups, and all of these are verified too. So no pair within
the radius stays untested, whatever the weights are, unless its ends are copies already or its sketch lies `SLACK`
(six deviations) under the similarity.

Fingerprints count each distinct shingle once, as the similarity does, so that a repeated passage does not rule them.
The radius is wide (a pair at a similarity of 0.8 differs in 10 bits on average, with a deviation of 3, so it is 4.7 deviations off).

Defined results: texts without words (null, empty) are copies of one another; equal texts and repeated rows are
copies; rows with a null id get a group but never name one; an empty table gives an empty one.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..closure import entity_closure
from ..session import cut_lineage, dealt, discard, stored
from .batches import chunks
from .line_dedup import bounded
from .simhash import SEED, fingerprint, shingles_of, words_of

WORDS, SIMILAR, RADIUS = 5, 0.8, 24
TILE, STRIPE, SKETCH, SLACK, HEAVIEST = 8192, 256, 64, 0.3, 4
RECORD = np.dtype([("node", "<i8"), ("label", "<i8"), ("fp", "<u8"), ("size", "<i8"), ("sketch", "u1", (SKETCH,))])
_RNG = np.random.default_rng(17)
MULTIPLY = _RNG.integers(1, 1 << 63, SKETCH, dtype=np.uint64) | np.uint64(1)
ADD = _RNG.integers(1, 1 << 63, SKETCH, dtype=np.uint64)


def shingle_hashes(text: str, words: int) -> np.ndarray:
    digest = xxhash.xxh64_intdigest
    found = shingles_of(words_of(text), words)
    return np.fromiter((digest(s, SEED) for s in found), np.uint64, len(found))


def node_of(text: str) -> int:
    """The number that stands for a text's words."""
    return xxhash.xxh64_intdigest(b" ".join(words_of(text)), 1) - (1 << 63)


def sketch_of(distinct: np.ndarray) -> np.ndarray:
    """A byte of each of the least mixed hashes: chance agreement, one in 256, only lets more pairs be verified."""
    least = np.full(SKETCH, np.uint64(2**64 - 1))
    for at in range(0, len(distinct), 4096):
        mixed = (distinct[at : at + 4096, None] ^ ADD) * MULTIPLY
        mixed ^= mixed >> np.uint64(31)
        least = np.minimum(least, mixed.min(0))
    return ((least * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(56)).astype(np.uint8)


def prints(docs: DataFrame, id: str, text: str, words: int) -> DataFrame:
    """(id, print, node, fp, size, sketch): print hashes the text, node stands for its words, size counts its distinct shingles."""

    def run(batches):
        for batch in batches:
            for part, texts in chunks(batch, text):
                rows = []
                for t in texts:
                    h = shingle_hashes(t, words)
                    own = np.unique(h)
                    rows.append((node_of(t), fingerprint(own) if len(own) else 0, len(own), sketch_of(own).tobytes()))
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.binary())
                yield pa.RecordBatch.from_arrays([part.column(id), part.column("print"), *(pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True))], names=[id, "print", "node", "fp", "size", "sketch"])

    return docs.select(id, text, F.xxhash64(text).alias("print")).mapInArrow(run, f"{id} {docs.schema[id].dataType.simpleString()}, print bigint, node bigint, fp bigint, size bigint, sketch binary")


def _pack(batches):
    """Rows of one class to tiles of at most TILE records."""

    def tile(kind, parts):
        rows = np.concatenate(parts)
        counts = np.bitwise_count(rows["fp"])
        return kind, xxhash.xxh64_intdigest(rows["node"].tobytes()) >> 1, int(counts.min()), int(counts.max()), rows.tobytes()

    def out(rows):
        names = ["kind", "tile", "low", "high", "records"]
        return pa.RecordBatch.from_arrays([pa.array(c, pa.binary() if n == "records" else pa.int64()) for c, n in zip(zip(*rows, strict=True), names, strict=True)], names=names)

    kind, parts, held = None, [], 0
    for b in batches:
        kinds = b.column("kind").to_numpy()
        rows = np.empty(len(b), RECORD)
        for name in ("node", "label", "size"):
            rows[name] = b.column(name).to_numpy()
        rows["fp"] = b.column("fp").to_numpy().view(np.uint64)
        if len(b):
            rows["sketch"] = np.frombuffer(b"".join(b.column("sketch").to_pylist()), np.uint8).reshape(-1, SKETCH)
        at = 0
        while at < len(b):
            if kinds[at] != kind:
                if parts:
                    yield out([tile(kind, parts)])
                kind, parts, held = int(kinds[at]), [], 0
            stop = min(at + TILE - held, at + int(np.argmax(np.append(kinds[at:] != kind, True))))
            parts.append(rows[at:stop])
            held += stop - at
            at = stop
            if held == TILE:
                yield out([tile(kind, parts)])
                parts, held = [], 0
    if parts:
        yield out([tile(kind, parts)])


def heaviest_forest(i: np.ndarray, j: np.ndarray, w: np.ndarray, n: int) -> np.ndarray:
    """Edges (places in i, j) of a heaviest spanning forest, by rounds that join each group along its heaviest edge."""
    label, kept = np.arange(n), []
    order = np.argsort(w, kind="stable")
    i, j, place = i[order], j[order], order
    while True:
        a, b = label[i], label[j]
        cross = a != b
        i, j, place, a, b = i[cross], j[cross], place[cross], a[cross], b[cross]
        if not len(i):
            return np.unique(np.concatenate(kept)) if kept else np.zeros(0, np.int64)
        best = np.full(n, -1)
        at = np.arange(len(i))
        np.maximum.at(best, a, at)
        np.maximum.at(best, b, at)
        chosen = np.unique(best[best >= 0])
        kept.append(place[chosen])
        low = label.copy()
        while True:
            m = np.minimum(low[a[chosen]], low[b[chosen]])
            new = low.copy()
            np.minimum.at(new, a[chosen], m)
            np.minimum.at(new, b[chosen], m)
            new = new[new]
            if (new == low).all():
                break
            low = new
        label = low[label]


def worth_verifying(i: np.ndarray, j: np.ndarray, w: np.ndarray, n: int) -> np.ndarray:
    """Places of a heaviest spanning forest's edges and of the heaviest few of each node."""
    if not len(i):
        return np.zeros(0, np.int64)
    node, place = np.concatenate([i, j]), np.tile(np.arange(len(i)), 2)
    order = np.lexsort((place, -w[place], node))
    node, place = node[order], place[order]
    starts = np.flatnonzero(np.concatenate([[True], node[1:] != node[:-1]]))
    rank = np.arange(len(node)) - np.repeat(starts, np.diff(np.append(starts, len(node))))
    return np.unique(np.concatenate([place[rank < HEAVIEST], heaviest_forest(i, j, w, n)]))


def _close(x: np.ndarray, y: np.ndarray, same: bool, similar: float, radius: int, across: bool):
    """(places in x, places in y, weights) of the pairs within the radius, in parts of bounded size."""
    for at in range(0, len(x), STRIPE):
        own = x[at : at + STRIPE]
        a, b = np.nonzero(np.bitwise_count(own["fp"][:, None] ^ y["fp"][None, :]) <= radius)
        if same:
            a, b = a[a + at < b], b[a + at < b]
        sa, sb = own["size"][a], y["size"][b]
        fits = np.minimum(sa, sb) >= similar * np.maximum(sa, sb)
        if across:
            fits &= own["label"][a] != y["label"][b]
        a, b = a[fits], b[fits]
        for part in range(0, len(a), 1 << 18):
            p, q = a[part : part + (1 << 18)], b[part : part + (1 << 18)]
            alike = (own["sketch"][p] == y["sketch"][q]).mean(1, dtype=np.float32)
            ok = alike >= similar - SLACK
            yield p[ok] + at, q[ok], alike[ok]


def _compare(similar: float, radius: int, across: bool):
    def worthy(x: np.ndarray, y: np.ndarray, same: bool):
        shift = 0 if same else len(x)
        n = shift + len(y)
        i, j, w = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.float32)
        for p, q, alike in _close(x, y, same, similar, radius, False):
            i, j, w = np.concatenate([i, p]), np.concatenate([j, q + shift]), np.concatenate([w, alike])
            if len(i) > 1 << 22:  # the second round brings what goes here
                keep = worth_verifying(i, j, w, n)
                i, j, w = i[keep], j[keep], w[keep]
        keep = worth_verifying(i, j, w, n)
        yield i[keep], j[keep] - shift

    def run(batches):
        for b in batches:
            for mine, other, same in zip(b.column("records"), b.column("other"), b.column("same").to_pylist(), strict=True):
                x, y = np.frombuffer(mine.as_py(), RECORD), np.frombuffer(other.as_py(), RECORD)
                for i, j in ((p, q) for p, q, _ in _close(x, y, same, similar, radius, True)) if across else worthy(x, y, same):
                    if len(i):
                        src, dst = x["node"][i], y["node"][j]
                        yield pa.RecordBatch.from_arrays([pa.array(np.minimum(src, dst)), pa.array(np.maximum(src, dst))], names=["src", "dst"])

    return run


def candidate_links(nodes: DataFrame, similar: float, radius: int, across: bool = False) -> DataFrame:
    """(src, dst) nodes to verify: enough for nearly all groups, or every pair of different labels."""
    kind = F.floor(F.log(F.greatest(F.col("size"), F.lit(1))) / -float(np.log(similar))).alias("kind")
    classed = dealt(nodes.select(kind, "node", "label", "fp", "size", "sketch"), "kind", F.pmod("node", F.lit(16))).sortWithinPartitions("kind", F.bit_count("fp"))
    tiles = cut_lineage(classed.mapInArrow(_pack, "kind bigint, tile bigint, low bigint, high bigint, records binary"))
    meta = tiles.select("kind", "tile", "low", "high")
    guest = meta.select(F.explode(F.array("kind", F.col("kind") - 1)).alias("kind"), (F.col("kind")).alias("own"), F.col("tile").alias("guest"), F.col("low").alias("glow"), F.col("high").alias("ghigh"))
    pairs = meta.join(guest, "kind").where((F.col("kind") != F.col("own")) | (F.col("tile") <= F.col("guest")))
    pairs = pairs.where((F.col("glow") - F.col("high") <= radius) & (F.col("low") - F.col("ghigh") <= radius)).select("tile", "guest")
    sides = tiles.select(F.col("tile").alias("guest"), F.col("records").alias("other"))
    met = dealt(pairs, "tile", "guest").join(tiles.select("tile", "records"), "tile").join(sides, "guest")
    return met.select("records", "other", (F.col("tile") == F.col("guest")).alias("same")).mapInArrow(_compare(similar, radius, across), "src bigint, dst bigint").distinct()


def own_text(texts: DataFrame) -> DataFrame:
    """Rows of (node, t), compressed, whose text is the node's: an id may stand for several texts."""

    def run(batches):
        for batch in batches:
            for part, found in chunks(batch, "t"):
                rows = [(n, zlib.compress(t.encode())) for n, t in zip(part.column(0).to_pylist(), found, strict=True) if node_of(t) == n]
                yield pa.RecordBatch.from_arrays([pa.array([n for n, _ in rows], pa.int64()), pa.array([z for _, z in rows], pa.binary())], names=["node", "t"])

    return texts.select("node", "t").mapInArrow(run, "node bigint, t binary")


def _verify(words: int, similar: float):
    def run(batches):
        for b in batches:
            src, dst = [], []
            for s, d, x, y in zip(*(b.column(c).to_pylist() for c in ("src", "dst", "x", "y")), strict=True):
                p, q = (np.unique(shingle_hashes(zlib.decompress(t).decode(), words)) for t in (x, y))
                both = len(np.intersect1d(p, q, assume_unique=True))
                if both >= similar * (len(p) + len(q) - both):
                    src.append(s)
                    dst.append(d)
            yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(dst, pa.int64())], names=["src", "dst"])

    return run


def copy_groups(docs: DataFrame, id: str = "doc_id", text: str = "text", words: int = WORDS, similar: float = SIMILAR, radius: int = RADIUS) -> DataFrame:
    """(id, print, node, group_id, label) of every row: group_id is the smallest id of its group of copies, label names a group even where ids are null."""
    seen = stored(prints(docs, id, text, words))
    nodes = stored(seen.groupBy("node").agg(F.min(id).alias("low"), F.count("*").alias("rows"), *(F.any_value(c).alias(c) for c in ("fp", "size", "sketch"))))
    some = nodes.where("size > 0")
    kind = "src bigint, dst bigint"

    def verified(links):
        wanted = links.select(F.col("src").alias("node")).unionByName(links.select(F.col("dst").alias("node"))).distinct().join(nodes, "node").select("node", F.col("low").alias("__low"))
        # few nodes are sent to every task, so that not all texts go through a shuffle for them
        texts = docs.select(F.col(id).alias("__id"), F.col(text).alias("t")).join(bounded(wanted), F.col("__id").eqNullSafe(F.col("__low")))
        texts = stored(own_text(texts).dropDuplicates(["node"]).select("node", "t"))
        # dealt, as joins with few texts move no links and what is kept of them may lie in one part
        met = dealt(links, "src", "dst").join(texts.select(F.col("node").alias("src"), F.col("t").alias("x")), "src").join(texts.select(F.col("node").alias("dst"), F.col("t").alias("y")), "dst")
        out = stored(met.mapInArrow(_verify(words, similar), kind))
        discard(texts)
        return out

    tried = cut_lineage(candidate_links(some.withColumn("label", F.col("node")), similar, radius))
    found = verified(tried)
    labels = entity_closure(found).withColumnsRenamed({"node": "n", "rep": "label"})
    labelled = some.join(labels, F.col("node") == F.col("n"), "left").withColumn("label", F.coalesce("label", "node")).drop("n")
    rest = cut_lineage(candidate_links(labelled, similar, radius, across=True).join(tried, ["src", "dst"], "left_anti"))
    reps = entity_closure(found.unionByName(verified(rest)))
    reps = reps.withColumnsRenamed({"node": "n", "rep": "label"})
    linked = nodes.join(reps, F.col("node") == F.col("n")).select("node", "low", "label")
    lows = linked.groupBy("label").agg(F.min("low").alias("group"))
    found = linked.join(lows, "label").select("node", "group", "label")
    alone = nodes.where("rows > 1").join(reps, F.col("node") == F.col("n"), "left_anti").select("node", F.col("low").alias("group"), F.col("node").alias("label"))
    told = found.unionByName(alone).withColumnRenamed("node", "__node")
    return seen.join(told, F.col("node") == F.col("__node"), "left").select(id, "print", "node", F.coalesce("group", F.col(id)).alias("group_id"), F.coalesce("label", "node").alias("label"))


def without_copies(docs: DataFrame, id: str = "doc_id", text: str = "text", words: int = WORDS, similar: float = SIMILAR) -> DataFrame:
    """One row of each group: that of the smallest id, null ids last; of rows of one id that of the least text hash, then the least row."""
    # rows of one id and text, which have one label, are counted, for only where they repeat is one of them to be chosen
    rows = copy_groups(docs, id, text, words, similar).groupBy("label", id, "print").agg(F.count("*").alias("n"))
    first = F.min(F.struct(F.col(id).isNull().alias("none"), F.col(id).alias("id"), "print", "n")).alias("k")
    kept = rows.groupBy("label").agg(first).select(F.col("k.id").alias("__id"), F.col("k.print").alias("__print"), (F.col("k.n") > 1).alias("__many"))
    met = docs.join(bounded(kept), F.col(id).eqNullSafe(F.col("__id")) & (F.xxhash64(text) == F.col("__print"))).drop("__id")
    one = met.where("__many").groupBy(F.col(id).alias("__id"), "__print").agg(F.min(F.struct(*docs.columns)).alias("__row"))
    return met.where("not __many").select(*docs.columns).unionByName(one.select(*(F.col(f"__row.{c}").alias(c) for c in docs.columns)))
