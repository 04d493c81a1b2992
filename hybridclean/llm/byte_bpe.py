"""Byte-level BPE: boundaries by a scan of transition functions, then cached pair merging of the slices.

Each code point becomes a class that already holds the short look-ahead the split pattern needs (a white
space followed by text, an apostrophe that opens a contraction). A small automaton over these classes says
where slices begin. It runs as an associative scan: blocks of the class array are reduced, all blocks at once,
to their state-to-state functions; these are composed by doubling; a second pass replays every block from its
now known entry state. No regular expression is used. The slices go through a cache of merged ids.

Defined results: a null text is an empty one, with no ids; texts of any length are handled whole (a slice of n
bytes merges in O(n log n)); repeated rows and extra columns do not matter. The vocabulary's path is a
parameter and its file is read once in each Python worker.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ..session import table
from .batches import chunks

# classes
LETTER, NUMBER, OTHER, SPACE_ON, SPACE_LAST, WHITE_LAST, SHORT, LONG, GAP = range(9)
# states: FRESH starts anything anew; LEAD holds a space that the next run takes; TAIL1/TAIL2 finish a contraction
FRESH, IN_LETTER, IN_NUMBER, IN_OTHER, IN_SPACE, LEAD, TAIL1, TAIL2 = range(8)
STATES = 8
BLOCK = 512
CACHED_BYTES = 64
#: Bytes of merged slices in each of two generations that a worker keeps; about so many for an entry and the objects' heads.
CACHE_BYTES, ENTRY = 48 << 20, 200


def _automaton() -> tuple[np.ndarray, np.ndarray]:
    """next state and whether a slice begins, by class * STATES + state."""
    nxt, begins = np.zeros((9, STATES), np.uint8), np.zeros((9, STATES), bool)
    run = {LETTER: IN_LETTER, NUMBER: IN_NUMBER, OTHER: IN_OTHER}
    for c in range(9):
        for s in range(STATES):
            if c == GAP:
                nxt[c, s] = FRESH
            elif s in (TAIL1, TAIL2):
                nxt[c, s] = FRESH if s == TAIL1 else TAIL1
            elif c in run:
                nxt[c, s], begins[c, s] = run[c], s not in (run[c], LEAD)
            elif c in (SHORT, LONG):
                joined = s in (IN_OTHER, LEAD)
                nxt[c, s], begins[c, s] = (IN_OTHER if joined else TAIL1 if c == SHORT else TAIL2), not joined
            elif c == SPACE_ON:
                nxt[c, s], begins[c, s] = IN_SPACE, s != IN_SPACE
            else:
                nxt[c, s], begins[c, s] = (LEAD if c == SPACE_LAST else FRESH), True
    return nxt.ravel(), begins.ravel()


NEXT, BEGINS = _automaton()
#: Code points that count as white space, first and last of each stretch.
WHITE = [(0x09, 0x0D), (0x20, 0x20), (0x85, 0x85), (0xA0, 0xA0), (0x1680, 0x1680), (0x2000, 0x200A), (0x2028, 0x2029), (0x202F, 0x202F), (0x205F, 0x205F), (0x3000, 0x3000)]
#: What may follow the apostrophe of a contraction.
CONTRACTIONS = ["s", "t", "re", "ve", "m", "ll", "d"]
_TABLES: dict = {}


def code_classes() -> np.ndarray:
    """LETTER, NUMBER, OTHER or SPACE_ON for each code point."""
    if "classes" not in _TABLES:
        by = {"L": LETTER, "N": NUMBER}
        found = np.fromiter((by.get(unicodedata.category(chr(i))[0], OTHER) for i in range(0x110000)), np.uint8, 0x110000)
        for a, b in WHITE:
            found[a : b + 1] = SPACE_ON
        _TABLES["classes"] = found
    return _TABLES["classes"]


def classify(points: np.ndarray, gaps: np.ndarray) -> np.ndarray:
    """The class of each code point; `gaps` are the places of separators between texts."""
    classes = code_classes()[points]
    classes[gaps] = GAP
    after = np.full(len(points), GAP, np.uint8)
    after[:-1] = classes[1:]
    last = (classes == SPACE_ON) & (after != SPACE_ON) & (after != GAP)
    quotes = np.flatnonzero((points == 0x27) & (classes == OTHER))
    pad = np.concatenate([np.where(classes == GAP, 0, points), np.zeros(2, points.dtype)])
    one, two = pad[quotes + 1], pad[quotes + 2]
    short, long = np.zeros(len(quotes), bool), np.zeros(len(quotes), bool)
    for x in CONTRACTIONS:
        if len(x) == 1:
            short |= one == ord(x)
        else:
            long |= (one == ord(x[0])) & (two == ord(x[1]))
    classes[last] = np.where(points[last] == 0x20, SPACE_LAST, WHITE_LAST)
    classes[quotes[short]] = SHORT
    classes[quotes[long & ~short]] = LONG
    return classes


def slice_starts(classes: np.ndarray) -> np.ndarray:
    """Where slices begin, by the associative scan over blocks of classes."""
    n = len(classes)
    if n == 0:
        return np.zeros(0, np.int64)
    rows = -(-n // BLOCK)
    padded = np.full(rows * BLOCK, GAP, np.uint8)
    padded[:n] = classes
    steps = np.ascontiguousarray(padded.reshape(rows, BLOCK).T).astype(np.intp) * STATES
    whole = np.broadcast_to(np.arange(STATES, dtype=np.uint8), (rows, STATES)).copy()
    for step in steps:
        whole = NEXT[step[:, None] + whole]
    # inclusive scan: after round r a row holds the composition of itself and the 2**r - 1 rows before
    reach = 1
    while reach < rows:
        whole[reach:] = np.take_along_axis(whole[reach:], whole[:-reach].astype(np.intp), 1)
        reach *= 2
    state = np.concatenate([[FRESH], whole[:-1, FRESH]]).astype(np.uint8)
    begins = np.empty((BLOCK, rows), bool)
    for i, step in enumerate(steps):
        at = step + state
        begins[i] = BEGINS[at]
        state = NEXT[at]
    return np.flatnonzero(begins.T.ravel()[:n])


class Merger:
    """Merged ids of slices, by the ranks of a vocabulary file."""

    def __init__(self, path: str):
        with open(path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.bytes_of = {v: k for k, v in self.ranks.items()}
        self.cache: dict[bytes, list[int]] = {}
        self.old: dict[bytes, list[int]] = {}
        self.held = 0

    def merge(self, piece: bytes) -> list[int]:
        """Join neighbours of least rank, leftmost first, until no pair is known."""
        ranks = self.ranks
        if piece in ranks:
            return [ranks[piece]]
        n = len(piece)
        end, right, left = list(range(1, n + 1)), list(range(1, n + 1)), list(range(-1, n - 1))
        alive = [True] * n
        heap = [(ranks[piece[i : i + 2]], i, i + 2) for i in range(n - 1) if piece[i : i + 2] in ranks]
        heapq.heapify(heap)
        while heap:
            _, i, stop = heapq.heappop(heap)
            j = right[i]
            if not alive[i] or j >= n or end[j] != stop:
                continue
            end[i], right[i], alive[j] = stop, right[j], False
            if right[i] < n:
                left[right[i]] = i
                if (r := ranks.get(piece[i : end[right[i]]])) is not None:
                    heapq.heappush(heap, (r, i, end[right[i]]))
            k = left[i]
            if k >= 0 and (r := ranks.get(piece[k:stop])) is not None:
                heapq.heappush(heap, (r, k, stop))
        return [ranks[piece[i : end[i]]] for i in range(n) if alive[i]]

    def ids(self, piece: bytes) -> list[int]:
        found = self.cache.get(piece)
        if found is None:
            found = self.old.get(piece) or self.merge(piece)
            if len(piece) <= CACHED_BYTES:
                self.held += ENTRY + len(piece) + 8 * len(found)
                if self.held > CACHE_BYTES:  # a full generation becomes the old one, so that common slices stay
                    self.old, self.cache, self.held = self.cache, {}, 0
                self.cache[piece] = found
        return found

    def decode(self, ids) -> bytes:
        of = self.bytes_of
        return b"".join([of[i] for i in ids])


def merger(path: str) -> Merger:
    if path not in _TABLES:
        _TABLES[path] = Merger(path)
    return _TABLES[path]


def split_texts(texts: list[str]) -> Iterator[tuple[bytes, np.ndarray, np.ndarray]]:
    """For each text: its UTF-8 bytes, the byte offsets where slices begin, and where they end."""
    joined = "\0".join(texts) + "\0"
    points = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
    lengths = np.fromiter(map(len, texts), np.int64, len(texts))
    stops = np.cumsum(lengths + 1) - 1
    starts = slice_starts(classify(points, stops))
    width = 1 + (points >= 0x80).astype(np.int8) + (points >= 0x800) + (points >= 0x10000)
    at = np.zeros(len(points) + 1, np.int64)
    np.cumsum(width, out=at[1:])
    bounds = np.searchsorted(starts, np.concatenate([[0], stops]))
    data = joined.encode()
    for i in range(len(texts)):
        low, high = at[stops[i] - lengths[i]], at[stops[i]]
        first = at[starts[bounds[i] : bounds[i + 1]]] - low
        yield data[low:high], first, np.concatenate([first[1:], [high - low]]) if len(first) else first


def encode_text(data: bytes, first: np.ndarray, last: np.ndarray, m: Merger) -> list[int]:
    get, out = m.cache.get, []
    for a, b in zip(first.tolist(), last.tolist(), strict=True):
        piece = data[a:b]
        out += get(piece) or m.ids(piece)
    return out


def _mapped(path: str, digests: bool, text: str, keep: list[str], fields: list):
    def run(batches):
        m = merger(path)
        for batch in batches:
            for part, texts in chunks(batch, text):
                rows = []
                for data, first, last in split_texts(texts):
                    ids = encode_text(data, first, last, m)
                    if digests:
                        rows.append((len(ids), hashlib.sha256(np.asarray(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(m.decode(ids)).hexdigest()))
                    else:
                        sizes = [len(m.bytes_of[i]) for i in ids]
                        rows.append((ids, np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64).tolist()[: len(ids)]))
                cols = [part.column(c) for c in keep] + [pa.array(list(c), f[1]) for c, f in zip(zip(*rows, strict=True), fields, strict=True)]
                yield pa.RecordBatch.from_arrays(cols, names=[*keep, *(f[0] for f in fields)])

    return run


def encode(docs: DataFrame, path: str, text: str = "text") -> DataFrame:
    """The frame's other columns with `ids` array<int> and `offsets` array<long>, the byte where each id begins."""
    return _with(docs, path, text, False, [("ids", pa.list_(pa.int32())), ("offsets", pa.list_(pa.int64()))], "ids array<int>, offsets array<bigint>")


def round_trip(docs: DataFrame, path: str, text: str = "text") -> DataFrame:
    """The frame's other columns with the number of ids and digests of the ids and of their decoded bytes."""
    return _with(docs, path, text, True, [("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())], "n_tokens bigint, ids_sha256 string, decoded_sha256 string")


def _with(docs, path, text, digests, fields, ddl):
    from pyspark.sql.types import StructType, _parse_datatype_string

    new = [f[0] for f in fields]
    keep = [c for c in docs.columns if c != text and c not in new]
    read = docs.select(*keep, text)
    kept = StructType([read.schema[c] for c in keep])
    return read.mapInArrow(_mapped(path, digests, text, keep, fields), StructType(kept.fields + _parse_datatype_string(ddl).fields))


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hybridclean import _tokenizer_assets

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return round_trip(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))
