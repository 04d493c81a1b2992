"""SimHash near-duplicates: tiled exact comparison by exclusive-or and bit counts.

Fingerprints are made in Arrow batches. Equal ones are merged first, so copies cost one row. Distinct ones
are tiled by the population counts of their `LANES` parts: the sum of the parts' differences never exceeds the number
of differing bits, so tile pairs whose counts differ by more than the radius are skipped without loss.
Each tile is packed into chunks of at most `TILE` fingerprints (a packed row, never a collected group), sent to the
tiles within the radius and compared as numpy arrays. A chunk pair returns links of a spanning forest of
what it found, not all pairs; `entity_closure` joins them to components.

Defined results: texts without words (null, empty) have fingerprint zero and link like any other; equal texts and
repeated rows share fingerprint and component; rows with a null id get a component but never name one; an
empty table gives an empty one; other columns are not read.
"""

from __future__ import annotations

from itertools import product

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..closure import entity_closure
from ..session import cut_lineage, dealt, table
from .batches import chunks

SEED, LANES, TILE, STRIPE = 42, 4, 4096, 256


def words_of(text: str) -> list[bytes]:
    """Words of a text, A-Z lower-cased, parted by space and the control characters 9 to 13."""
    return text.encode().lower().split()


def shingles_of(words: list[bytes], k: int) -> list[bytes]:
    """k-word shingles, repeats included; fewer words make one shingle, none makes none."""
    if len(words) <= k:
        return [b" ".join(words)] if words else []
    return list(map(b" ".join, zip(*(words[i:] for i in range(k)), strict=False)))


def fingerprint(hashes: np.ndarray) -> int:
    """Bits set in more than half of the hashes, as a signed 64-bit number."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        ones += np.unpackbits(hashes[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view(np.int64)[0])


def text_fingerprint(text: str, k: int) -> int:
    found = shingles_of(words_of(text), k)
    digest = xxhash.xxh64_intdigest
    return fingerprint(np.fromiter((digest(s, SEED) for s in found), np.uint64, len(found))) if found else 0


def fingerprints(docs: DataFrame, id: str = "doc_id", text: str = "text", words: int = 3) -> DataFrame:
    """(id, fp long) of every row."""

    def run(batches):
        for batch in batches:
            for part, texts in chunks(batch, text):
                yield pa.RecordBatch.from_arrays([part.column(id), pa.array([text_fingerprint(t, words) for t in texts], pa.int64())], names=[id, "fp"])

    return docs.select(id, text).mapInArrow(run, f"{id} {docs.schema[id].dataType.simpleString()}, fp bigint")


# ------------------------------------------------------------------------------------------------ tiles


def lane_counts(fp: str = "fp", lanes: int = LANES) -> list[str]:
    """SQL: population count of each of the fingerprint's equal parts."""
    width = 64 // lanes
    return [f"bit_count(shiftrightunsigned({fp}, {i * width}) & {(1 << width) - 1}L)" for i in range(lanes)]


def steps_within(radius: int, lanes: int = LANES) -> list[tuple[int, ...]]:
    """Differences of tile coordinates to visit: their sum within the radius, one of each opposite pair."""
    near = [d for d in product(range(-radius, radius + 1), repeat=lanes) if sum(map(abs, d)) <= radius]
    return [d for d in near if d >= (0,) * lanes]


def _pack(batches):
    """Rows (tile, fp) to rows (tile, chunk, fps): chunks of at most TILE fingerprints."""
    held: dict[int, list[np.ndarray]] = {}
    count: dict[int, int] = {}

    def flush(tile):
        fps = np.concatenate(held.pop(tile))
        del count[tile]
        return [(tile, xxhash.xxh64_intdigest(fps[i : i + TILE].tobytes()) >> 1, fps[i : i + TILE].tobytes()) for i in range(0, len(fps), TILE)]

    def batch_of(rows):
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.int64(), pa.binary()), strict=True)], names=["tile", "chunk", "fps"])

    for b in batches:
        tile, fp = b.column("tile").to_numpy(), b.column("fp").to_numpy()
        order = np.argsort(tile, kind="stable")
        tile, fp = tile[order], fp[order]
        cuts = np.flatnonzero(np.concatenate([[True], tile[1:] != tile[:-1]])) if len(tile) else []
        out = []
        for a, z in zip(cuts, [*cuts[1:], len(tile)], strict=True):
            t = int(tile[a])
            held.setdefault(t, []).append(fp[a:z].copy())
            count[t] = count.get(t, 0) + z - a
            if count[t] >= TILE:
                out += flush(t)
        if out:
            yield batch_of(out)
    if held:
        yield batch_of([row for t in list(held) for row in flush(t)])


def forest(a: np.ndarray, b: np.ndarray, radius: int, same: bool) -> list[tuple[int, int]]:
    """Links (fingerprint, least fingerprint of its group) among two chunks, two fingerprints linking at the radius."""
    left, right = [], []
    ua, ub = a.view(np.uint64), b.view(np.uint64)  # of signed numbers numpy counts the bits of the absolute value
    for at in range(0, len(a), STRIPE):
        near = np.bitwise_count(ua[at : at + STRIPE, None] ^ ub[None, :]) <= radius
        i, j = np.nonzero(near)
        i += at
        if same:
            i, j = i[i < j], j[i < j]
        left.append(i)
        right.append(j)
    i, j = np.concatenate(left), np.concatenate(right)
    if not len(i):
        return []
    nodes, place = np.unique(np.concatenate([a[i], b[j]]), return_inverse=True)
    i, j = place[: len(i)], place[len(i) :]
    label = np.arange(len(nodes))
    while True:
        low = label.copy()
        least = np.minimum(label[i], label[j])
        np.minimum.at(low, i, least)
        np.minimum.at(low, j, least)
        low = low[low]
        if (low == label).all():
            break
        label = low
    return [(int(nodes[k]), int(nodes[label[k]])) for k in np.flatnonzero(label != np.arange(len(nodes)))]


def _compare(radius: int):
    def run(batches):
        for b in batches:
            out = []
            for mine, other, same in zip(b.column("fps").to_pylist(), b.column("other").to_pylist(), b.column("same").to_pylist(), strict=True):
                out += forest(np.frombuffer(mine, np.int64), np.frombuffer(other, np.int64), radius, same)
            if out:
                src, dst = zip(*out, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(dst, pa.int64())], names=["src", "dst"])

    return run


def links(distinct: DataFrame, radius: int, lanes: int = LANES) -> DataFrame:
    """(src, dst) fingerprints, a spanning set of the links at `radius` bits or fewer among distinct values of `fp`."""
    base = 64 // lanes + 1 + 2 * radius  # coordinates shifted by the radius stay within one digit
    tile = " + ".join(f"({c} + {radius}) * {base**i}L" for i, c in enumerate(reversed(lane_counts(lanes=lanes))))
    packed = dealt(distinct.select(F.expr(f"cast({tile} as bigint)").alias("tile"), "fp"), "tile").mapInArrow(_pack, "tile bigint, chunk bigint, fps binary")
    packed = cut_lineage(packed)
    steps = [sum(x * base ** (lanes - 1 - i) for i, x in enumerate(d)) for d in steps_within(radius, lanes)]
    guests = packed.select(F.explode(F.array(*(F.lit(s).cast("bigint") for s in steps))).alias("step"), "tile", F.col("chunk").alias("guest"), F.col("fps").alias("other"))
    guests = guests.select((F.col("tile") + F.col("step")).alias("tile"), "step", "guest", "other")
    met = packed.join(guests, "tile").where("step <> 0 or chunk <= guest").select("fps", "other", F.expr("step = 0 and chunk = guest").alias("same"))
    return met.mapInArrow(_compare(radius), "src bigint, dst bigint")


def near_groups(prints: DataFrame, id: str = "doc_id", radius: int = 2, lanes: int = LANES) -> DataFrame:
    """The rows of (id, fp) with `component_id`: the smallest id reachable by links of `radius` bits or fewer."""
    prints = cut_lineage(prints.select(id, "fp"))
    distinct = cut_lineage(prints.groupBy("fp").agg(F.min(id).alias("low"), F.count("*").alias("rows")))
    reps = entity_closure(links(distinct, radius, lanes))
    linked = distinct.join(reps, F.col("fp") == F.col("node")).select("fp", "rep", "low")
    lows = linked.groupBy("rep").agg(F.min("low").alias("component"))
    shared = linked.join(lows, "rep").select("fp", "component")
    alone = distinct.where("rows > 1").join(reps, F.col("fp") == F.col("node"), "left_anti").select("fp", F.col("low").alias("component"))
    found = shared.unionByName(alone).withColumnRenamed("fp", "__fp")
    return prints.join(found, F.col("fp") == F.col("__fp"), "left").select(id, "fp", F.coalesce("component", F.col(id)).alias("component_id"))


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = near_groups(fingerprints(docs))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
