"""Best-fit packing of tokenised documents into sequences of bounded length, by linear grouping.

Only the histogram of piece lengths (at most `capacity` rows, whatever the input) reaches the driver. There,
lengths above `small_from` are ranked and cut into groups of equal cardinality, each rounded up to its
group's largest; few-size configurations are optimised by column generation (a simplex basis over the groups,
priced by a knapsack over the capacity); actual lengths then take the rounded slots and small ones go where
they fit best. The outcome, kinds of sequences with their multiplicity, does not grow with the input either.
Pieces are matched to slots by their rank within their length, counted in as many parts as the histogram asks for, so
that no length, however frequent, needs a task of its own.

Defined results: a null text is an empty one and has the end id only; repeated rows and ties are pieces of their
own; texts of any length are cut into whole pieces; an empty table gives an empty one; other columns are not read.
"""

from __future__ import annotations

import bisect
import unicodedata
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import cut_lineage, table
from .batches import Kept, chunks

CAPACITY, END_ID = 4096, 1
END = END_ID.to_bytes(4, "little")
#: Rows of one length that are ranked in one part, at most and at least.
PART_ROWS, LEAST_ROWS = 1 << 18, 64
#: (share of the capacity above which a length counts as large, groups): each is planned, the fewest sequences win.
GROUPINGS = ((1 / 2, 24), (1 / 4, 24), (1 / 4, 48), (1 / 8, 48))
#: Fixed value: separators that Python's split takes for white space and the vocabulary's normaliser does not.
CONTROLS = "\x1c\x1d\x1e\x1f"
#: Fixed value: the vocabulary's split pattern.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: The characters that stand for bytes in the vocabulary: visible ones for themselves, others from 256 on.
VISIBLE = [*range(33, 127), *range(161, 173), *range(174, 256)]
BYTE_CHARS = [chr(b if b in VISIBLE else 256 + sum(c not in VISIBLE for c in range(b))) for b in range(256)]
_LOADED: dict = {}


class WordTokenizer:
    """Ids of a text, word by word: white space always parts tokens in this vocabulary, so each lower-cased
    white-space-free stretch has ids of its own, kept once computed; the pieces its pattern cuts it into are kept beside it."""

    def __init__(self, path: str):
        import regex
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.whole.encode_special_tokens = True
        self.tokenize = self.whole.model.tokenize
        self.pattern = regex.compile(PATTERN)
        self.bytes_of = [i.to_bytes(4, "little") for i in range(1 + max(self.whole.get_vocab().values()))]
        self.words = Kept(self.word, 96 << 20)

    def piece(self, piece: str) -> bytes:
        of = self.bytes_of
        if not (piece.isascii() and piece.isprintable() and " " not in piece):  # other bytes have characters that stand for them
            piece = "".join([BYTE_CHARS[b] for b in piece.encode()])
        return b"".join([of[t.id] for t in self.tokenize(piece)])

    def word(self, word: str) -> bytes:
        """The ids of a word in NFC."""
        if not word.isascii() and "\u03a3" in word:  # its lower case depends on its place in Python only
            return self.encoded(word)
        plain = word.lower()
        if plain.isascii() and plain.isalpha():
            return self.piece(plain)
        pieces = self.pattern.findall(plain)
        if pieces == [word]:
            return self.piece(word)
        return b"".join(map(self.words.__getitem__, pieces))

    def encoded(self, text: str) -> bytes:
        return np.array(self.whole.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def packed(self, text: str) -> bytes:
        """The ids as little-endian unsigned 32-bit numbers."""
        if not text.isascii():
            if "\u0085" in text:
                return self.encoded(text)
            text = unicodedata.normalize("NFC", text)
        if any(c in text for c in CONTROLS):
            return self.encoded(text)
        return b"".join(map(self.words.__getitem__, (text if "\u03a3" in text else text.lower()).split()))

    def ids(self, text: str) -> list[int]:
        return np.frombuffer(self.packed(text), "<u4").tolist()


def word_tokenizer(path: str) -> WordTokenizer:
    if path not in _LOADED:
        _LOADED[path] = WordTokenizer(path)
    return _LOADED[path]


PIECE = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64())])


def _pieces(path: str, capacity: int, with_ids: bool):
    schema = PIECE.append(pa.field("ids", pa.list_(pa.int32()))) if with_ids else PIECE

    def run(batches):
        t = word_tokenizer(path)
        for batch in batches:
            for part, texts in chunks(batch, "text"):
                rows = []
                for doc, text in zip(part.column("doc_id").to_pylist(), texts, strict=True):
                    ids = np.frombuffer(t.packed(text) + END, "<u4")
                    for k, at in enumerate(range(0, len(ids), capacity)):
                        own = ids[at : at + capacity]
                        rows.append((doc, k, at, len(own), zlib.crc32(own.tobytes()), *([own.astype(np.int32).tolist()] if with_ids else [])))
                yield pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

    return run


def cut_pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """Pieces of the documents (doc_id, text): doc_id, piece, start, length, ids_crc32 and, if asked, ids."""
    ddl = "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids array<int>" * with_ids
    return docs.select(F.col("doc_id").cast("bigint"), "text").mapInArrow(_pieces(path, capacity, with_ids), ddl)


# ---------------------------------------------------------------------------------------------- planning


def group_lengths(counts: dict[int, int], above: int, groups: int) -> list[Counter]:
    """Lengths over `above`, longest first, in runs of equal cardinality (a length may be shared by runs)."""
    large = sorted((n for n in counts if n > above), reverse=True)
    total = sum(counts[n] for n in large)
    if not total:
        return []
    quota, out = -(-total // groups), [Counter()]
    room = quota
    for n in large:
        left = counts[n]
        while left:
            if not room:
                out.append(Counter())
                room = quota
            take = min(left, room)
            out[-1][n] += take
            left, room = left - take, room - take
    return out


def best_pattern(values: np.ndarray, sizes: list[int], capacity: int) -> tuple[float, np.ndarray]:
    """The most valuable multiset of sizes that fits: a knapsack over capacities, one more item each round."""
    order = [i for i in range(len(sizes)) if values[i] > 1e-12]
    best, took = np.zeros(capacity + 1), []
    for _ in range(capacity // min(sizes)):
        new, choice = best.copy(), np.full(capacity + 1, -1)
        for i in order:
            s = sizes[i]
            got = best[: capacity + 1 - s] + values[i]
            better = got > new[s:] + 1e-12
            new[s:][better], choice[s:][better] = got[better], i
        if (choice < 0).all():
            break
        took.append(choice)
        best = new
    pattern, room = np.zeros(len(sizes), int), capacity
    for choice in reversed(took):
        if (i := choice[room]) >= 0:
            pattern[i] += 1
            room -= sizes[i]
    return float(values @ pattern), pattern


def configurations(sizes: list[int], demand: list[int], capacity: int, rounds: int = 600) -> list[tuple[tuple[int, ...], int]]:
    """Patterns over the sizes and how often to use each, meeting the demand; few sequences in all."""
    k = len(sizes)
    need = np.array(demand, float)
    basis = np.diag([capacity // s for s in sizes]).astype(float)
    inverse = np.linalg.inv(basis)
    for _ in range(rounds):
        dual = inverse.sum(0)
        value, pattern = best_pattern(dual, sizes, capacity)
        if value <= 1 + 1e-7:
            break
        step, x = inverse @ pattern, inverse @ need
        ratio = np.where(step > 1e-9, x / np.where(step > 1e-9, step, 1), np.inf)
        if not np.isfinite(ratio.min()):
            break
        basis[:, int(ratio.argmin())] = pattern
        inverse = np.linalg.inv(basis)
    uses = np.floor(np.maximum(inverse @ need, 0) + 1e-9).astype(int)
    left = np.array(demand)
    out: Counter = Counter()
    for j in range(k):
        pattern = basis[:, j].astype(int)
        n = min([uses[j], *(left[i] // pattern[i] for i in range(k) if pattern[i])])
        if n > 0:
            out[tuple(pattern.tolist())] += int(n)
            left -= n * pattern
    while left.sum():  # what rounding left over: largest first
        room, pattern = capacity, [0] * k
        for i in range(k):
            take = min(int(left[i]), room // sizes[i])
            pattern[i], room = take, room - take * sizes[i]
        n = max(1, min(int(left[i] // pattern[i]) for i in range(k) if pattern[i]))
        out[tuple(pattern)] += n
        left -= n * np.array(pattern)
    return list(out.items())


def plan_sequences(counts: dict[int, int], capacity: int = CAPACITY, groupings=GROUPINGS) -> list[tuple[tuple[int, ...], int]]:
    """The plan with the fewest sequences among the groupings given; the first that meets the lower bound ends it."""
    least, best = -(-sum(n * c for n, c in counts.items()) // capacity), None
    for share, groups in groupings:
        plan = plan_grouped(counts, capacity, int(capacity * share), groups)
        used = sum(n for _, n in plan)
        if best is None or used < best[0]:
            best = used, plan
        if used == least:
            break
    return best[1]


def plan_grouped(counts: dict[int, int], capacity: int, small_from: int, groups: int) -> list[tuple[tuple[int, ...], int]]:
    """Kinds of sequences, (lengths, how many), that hold exactly the lengths counted."""
    kinds: list[tuple[tuple[int, ...], int]] = []
    if counts.get(capacity):
        kinds.append(((capacity,), counts[capacity]))
    grouped = group_lengths({n: c for n, c in counts.items() if n < capacity}, small_from, groups)
    open_kinds: list[tuple[tuple[int, ...], int]] = []
    if grouped:
        sizes = [max(g) for g in grouped]
        wanted: dict[int, int] = {}
        for s, g in zip(sizes, grouped, strict=True):
            wanted[s] = wanted.get(s, 0) + sum(g.values())
        merged = sorted(wanted, reverse=True)
        queues = {s: Counter() for s in merged}
        for s, g in zip(sizes, grouped, strict=True):
            queues[s] += g
        for pattern, n in configurations(merged, [wanted[s] for s in merged], capacity):
            slots = [merged[i] for i, c in enumerate(pattern) for _ in range(c)]
            while n:
                # the longest actual lengths of each group take its slots; runs of equal lengths at once
                takes, used, run = [], Counter(), n
                heads = {s: sorted(queues[s].items(), reverse=True) for s in set(slots)}
                for s in slots:
                    skip, pick = used[s], None
                    for length, c in heads[s]:
                        if skip < c:
                            pick = length
                            break
                        skip -= c
                    used[s] += 1
                    takes.append((s, pick))
                for (s, pick), times in Counter(takes).items():
                    if pick is not None:
                        run = min(run, max(1, queues[s][pick] // times))
                for (s, pick), times in Counter(takes).items():
                    if pick is not None:
                        queues[s][pick] -= run * times
                        if not queues[s][pick]:
                            del queues[s][pick]
                if lengths := tuple(p for _, p in takes if p is not None):
                    open_kinds.append((lengths, run))
                n -= run
    return kinds + fill(open_kinds, {n: c for n, c in counts.items() if n <= small_from and n < capacity}, capacity)


def fill(kinds: list[tuple[tuple[int, ...], int]], small: dict[int, int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Small lengths, longest first, each into the fullest sequence with room; new ones once none has."""
    by_room: dict[int, list] = defaultdict(list)
    for lengths, n in kinds:
        by_room[capacity - sum(lengths)].append([lengths, n])
    rooms = sorted(by_room)
    for length in sorted(small, reverse=True):
        left = small[length]
        while left:
            i = bisect.bisect_left(rooms, length)
            if i == len(rooms):
                by_room[capacity].append([(), -(-left // (capacity // length))])
                rooms.append(capacity)
                continue
            room = rooms[i]
            lengths, n = by_room[room].pop()
            if not by_room[room]:
                del by_room[room], rooms[i]
            fits = min(room // length, left)
            many = min(n, left // fits)
            if n > many:
                _put(by_room, rooms, room, [lengths, n - many])
            _put(by_room, rooms, room - fits * length, [lengths + (length,) * fits, many])
            left -= many * fits
    return [(tuple(k), n) for v in by_room.values() for k, n in v if k]


def _put(by_room, rooms, room, kind):
    if room not in by_room:
        bisect.insort(rooms, room)
    by_room[room].append(kind)


def slots_of(kinds: list[tuple[tuple[int, ...], int]]) -> dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """By length: first rank of each run of slots, the sequence of that rank, the place in it."""
    runs, seen, base = defaultdict(list), Counter(), 0
    for lengths, n in kinds:
        at = 0
        for length in lengths:
            runs[length].append((seen[length], base, at))
            seen[length] += n
            at += length
        base += n
    return {k: tuple(np.array(c, np.int64) for c in zip(*v, strict=True)) for k, v in runs.items()}


# ---------------------------------------------------------------------------------------------- operator


def pack_pieces(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """The pieces (any frame with doc_id, piece, length, ids_crc32) with `sequence_id` and `offset`."""
    spark = pieces.sparkSession
    cols = [c for c in pieces.columns if c not in ("sequence_id", "offset")]
    # at most capacity rows; then as many more as there are parts of PART_ROWS
    lengths = {r["length"]: r["count"] for r in pieces.groupBy("length").count().collect()}
    fair = sum(lengths.values()) // (4 * int(spark.conf.get("spark.sql.shuffle.partitions")))
    rows = max(LEAST_ROWS, min(PART_ROWS, fair))
    parts = {n: -(-c // rows) for n, c in lengths.items() if c > rows}
    salt = F.coalesce(F.create_map(*(F.lit(int(x)) for kv in parts.items() for x in kv))[F.col("length").cast("int")], F.lit(1)) if parts else F.lit(1)
    dealt = pieces.select(*cols, F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), salt).alias("__part"))
    counted = dealt.groupBy("length", "__part").count().toPandas().sort_values(["length", "__part"])
    counts = counted.groupby("length")["count"].sum().to_dict()
    before = counted.groupby("length")["count"].cumsum() - counted["count"]
    first = dict(zip(zip(counted["length"].tolist(), counted["__part"].tolist(), strict=True), before.tolist(), strict=True))
    slots = slots_of(plan_sequences({int(a): int(b) for a, b in counts.items()}, capacity))
    shared = spark.sparkContext.broadcast((first, slots))
    w = Window.partitionBy("length", "__part").orderBy("doc_id", "piece", "ids_crc32")
    ranked = dealt.withColumn("__rank", F.row_number().over(w) - 1)

    def run(batches):
        first, slots = shared.value
        for b in batches:
            length, part, rank = (b.column(c).to_numpy(zero_copy_only=False) for c in ("length", "__part", "__rank"))
            seq, at = np.zeros(len(rank), np.int64), np.zeros(len(rank), np.int64)
            for n in np.unique(length):
                own = np.flatnonzero(length == n)
                low, base, place = slots[int(n)]
                r = rank[own] + np.array([first[int(n), int(p)] for p in part[own]], np.int64)
                i = np.searchsorted(low, r, "right") - 1
                seq[own], at[own] = base[i] + r - low[i], place[i]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in cols), pa.array(seq), pa.array(at)], names=[*cols, "sequence_id", "offset"])

    fields = [f.simpleString().replace(":", " ", 1) for f in (ranked.schema[c] for c in cols)]
    return ranked.mapInArrow(run, ", ".join([*fields, "sequence_id bigint", "offset bigint"]))


def pack_documents(docs: DataFrame, path: str, capacity: int = CAPACITY) -> DataFrame:
    """Cut and pack (doc_id, text); the pieces are computed once and kept in the shared checkpoint folder."""
    return pack_pieces(cut_lineage(cut_pieces(docs, path, capacity)), capacity)


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hybridclean import _tokenizer_assets

    return pack_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
