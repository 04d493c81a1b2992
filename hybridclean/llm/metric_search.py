"""Exact top-k inner products by best-first search of M-trees with paged nodes.

Inner product becomes distance: candidates get one more coordinate that brings all to one length, queries
a zero there; the nearer candidate is then the one of greater product. Each part gets an M-tree over the distinct
vectors it holds (copies share one entry that keeps the `k` + 1 smallest ids, which is all a query can need). Pages hold
at most `PAGE` entries with their distance to the page's routing vector, routing entries hold a covering
radius. A search opens pages in the order of their least possible distance, skips entries by the stored
parent distances before computing theirs, and stops when no open page can hold a better score.

Queries are read in blocks of at most `BLOCK` vectors, packed into rows of their own, and each block meets each part of
the candidates (about `SHARE` vectors at most): a stated query set against all rows, in blocks. A task holds one
part's tree and streams the queries past it. Every part returns its best k for each query, ranked again by a window.

Defined results: vectors that are null, empty or hold null or non-finite components take no part (neither as
queries nor as candidates); a candidate of another length than the query's is none; ties go to the smaller id;
rows that repeat an id are candidates of their own, and a query's own id is never one; rows with a null id take no part; fewer candidates than
k give fewer rows; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import table

PAGE, BLOCK, SHARE = 128, 512, 20_000
#: Rounding allowed for in distances, as a part of the longest vectors' length.
SLACK = 1e-7


class MTree:
    """A metric tree over the rows of a float matrix; nodes are numpy pages."""

    def __init__(self, points: np.ndarray, page: int = PAGE):
        self.points = points
        self.leaves: list[bool] = []
        self.entries: list[np.ndarray] = []  # of a leaf: rows of points; of an inner page: child pages
        self.routing: list[np.ndarray] = []  # routing rows of an inner page's entries
        self.radius: list[np.ndarray] = []
        self.parent: list[np.ndarray] = []  # distance of each entry to the page's own routing vector
        rng = np.random.default_rng(3)
        self.root = self._build(np.arange(len(points)), None, page, rng) if len(points) else None

    def _distances(self, rows: np.ndarray, at: int) -> np.ndarray:
        return np.linalg.norm(self.points[rows] - self.points[at], axis=1)

    def _add(self, leaf, entries, routing, radius, parent) -> int:
        self.leaves.append(leaf)
        self.entries.append(entries)
        self.routing.append(routing)
        self.radius.append(radius)
        self.parent.append(parent)
        return len(self.leaves) - 1

    def _build(self, rows: np.ndarray, center: int | None, page: int, rng) -> int:
        if len(rows) <= page:
            zero = np.zeros(len(rows))
            return self._add(True, rows, rows, zero, zero if center is None else self._distances(rows, center))
        pick = min(page, max(2, -(-len(rows) // page)))
        seeds = rng.choice(rows, pick, replace=False)
        p, s = self.points[rows], self.points[seeds]
        near = ((p * p).sum(1)[:, None] - 2 * p @ s.T + (s * s).sum(1)[None, :]).argmin(1)
        kids, used, radii = [], [], []
        for j in range(pick):
            own = rows[near == j]
            if not len(own):
                continue
            if len(own) == len(rows):  # no split found: points too alike, deal them out
                halves = np.array_split(own, -(-len(own) // page) if len(own) <= page * page else page)
                for h in halves:
                    kids.append(self._build(h, int(h[0]), page, rng))
                    used.append(int(h[0]))
                    radii.append(self._distances(h, int(h[0])).max())
                break
            kids.append(self._build(own, int(seeds[j]), page, rng))
            used.append(int(seeds[j]))
            radii.append(self._distances(own, int(seeds[j])).max())
        routing = np.array(used)
        return self._add(False, np.array(kids), routing, np.array(radii), np.zeros(len(used)) if center is None else self._distances(routing, center))

    def nearest(self, query: np.ndarray, slack: float, bound, visit) -> None:
        """Open pages best first; `bound()` is the distance beyond which nothing is wanted, `visit(rows)` takes entries."""
        if self.root is None:
            return
        heap = [(0.0, self.root, None)]
        while heap:
            least, node, to_center = heapq.heappop(heap)
            limit = bound() + slack
            if least > limit:
                return
            entries, routing, radius = self.entries[node], self.routing[node], self.radius[node]
            if to_center is not None:
                near = np.abs(to_center - self.parent[node]) - radius <= limit
                entries, routing, radius = entries[near], routing[near], radius[near]
            if not len(entries):
                continue
            if self.leaves[node]:
                visit(entries)
                continue
            d = np.linalg.norm(self.points[routing] - query, axis=1)
            for child, far, r in zip(entries.tolist(), d.tolist(), radius.tolist(), strict=True):
                if (low := max(0.0, far - r)) <= limit:
                    heapq.heappush(heap, (low, child, far))


def enough(ids: np.ndarray, k: int) -> np.ndarray:
    """So many of the sorted ids that k are left whichever one of them is taken out."""
    n = k + 1
    while n < len(ids) and n - np.unique(ids[:n], return_counts=True)[1].max() < k:
        n *= 2
    return ids[:n]


class Forest:
    """Distinct vectors of one length with their smallest ids, and the tree over them."""

    def __init__(self, vectors: np.ndarray, ids: np.ndarray, k: int):
        order = np.lexsort((ids, *vectors.T[::-1]))
        vectors, ids = vectors[order], ids[order]
        new = np.concatenate([[True], (vectors[1:] != vectors[:-1]).any(1)])
        self.vectors = vectors[new]
        starts = np.flatnonzero(new)
        stops = np.append(starts[1:], len(ids))
        self.ids = [enough(ids[a:b], k) for a, b in zip(starts, stops, strict=True)]
        exact = self.vectors.astype(np.float64)
        squares = (exact * exact).sum(1)
        self.top = squares.max()
        self.tree = MTree(np.concatenate([exact, np.sqrt(self.top - squares)[:, None]], 1))

    def best(self, query: np.ndarray, own: int, k: int) -> list[tuple[int, int]]:
        """The k best (score, id): greatest score first, then smallest id."""
        q = query.astype(np.float64)
        qq = float(q @ q)
        kept: list[tuple[int, int]] = []  # heap of (score, -id), worst first

        def bound():
            # a score s is at squared distance |q|^2 + top - 2 s; equal scores must still be seen for their ids
            return np.inf if len(kept) < k else float(np.sqrt(max(0.0, qq + self.top - 2 * kept[0][0])))

        def visit(rows):
            scores = self.vectors[rows] @ query
            if len(kept) == k:
                good = scores >= kept[0][0]
                rows, scores = rows[good], scores[good]
            for r, s in zip(rows.tolist(), scores.tolist(), strict=True):
                if len(kept) == k and s < kept[0][0]:
                    continue
                for i in self.ids[r].tolist():
                    if i == own:
                        continue
                    item = (s, -i)
                    if len(kept) < k:
                        heapq.heappush(kept, item)
                    elif item > kept[0]:
                        heapq.heapreplace(kept, item)
                    else:
                        break

        self.tree.nearest(np.append(q, 0.0), SLACK * float(np.sqrt(qq + self.top)), bound, visit)
        return [(s, -i) for s, i in sorted(kept, key=lambda x: (-x[0], -x[1]))]


def quantised(df: DataFrame, id: str, vector: str, scale: int) -> DataFrame:
    """(id, v array<long>) of the rows that take part."""
    x = F.col(vector)
    good = F.size(x) > 0
    fine = F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c.cast("double")) & (F.abs(c.cast("double")) < float("inf")))
    rows = df.where(F.col(id).isNotNull() & x.isNotNull() & good & fine)
    return rows.select(F.col(id).cast("bigint").alias("id"), F.transform(x, lambda c: F.floor(c.cast("double") * scale)).alias("v"))


def _matrix(column) -> tuple[np.ndarray, np.ndarray]:
    """The values of a list column and the length of each list."""
    lists = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    offsets = lists.offsets.to_numpy()
    return lists.flatten().to_numpy(), np.diff(offsets)


def _blocks(batches) -> Iterator[pa.RecordBatch]:
    """Rows (id, v) to rows (ids, values, width): vectors of one length, at most BLOCK in a row."""
    for b in batches:
        ids = b.column("id").to_numpy()
        values, sizes = _matrix(b.column("v"))
        starts = np.cumsum(sizes) - sizes
        rows = []
        for w in np.unique(sizes):
            own = np.flatnonzero(sizes == w)
            for at in range(0, len(own), BLOCK):
                part = own[at : at + BLOCK]
                v = values[(starts[part][:, None] + np.arange(w)).ravel()]
                rows.append((ids[part].astype(np.int64).tobytes(), v.astype(np.int64).tobytes(), int(w)))
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.binary(), pa.binary(), pa.int32()), strict=True)], names=["ids", "values", "width"])


def _search(k: int):
    """Rows sorted by (part, width), candidates before queries: one forest at a time, queries streamed past it."""

    def run(batches):
        at, held, forest = None, [], None
        for b in batches:
            out: tuple[list, list, list] = ([], [], [])
            cols = [b.column(c).to_pylist() for c in ("part", "width", "asks", "ids", "values")]
            for part, width, asks, ids, values in zip(*cols, strict=True):
                if at != (part, width):
                    at, held, forest = (part, width), [], None
                ids, values = np.frombuffer(ids, np.int64), np.frombuffer(values, np.int64).reshape(-1, width)
                if not asks:
                    held.append((ids, values))
                    continue
                if forest is None and held:
                    forest = Forest(np.concatenate([v for _, v in held]), np.concatenate([i for i, _ in held]), k)
                    held = []
                if forest is None:
                    continue
                for own, q in zip(ids.tolist(), values, strict=True):
                    for s, i in forest.best(q, own, k):
                        for c, x in zip(out, (own, i, s), strict=True):
                            c.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], names=["query_id", "vec_id", "score"])

    return run


def top_products(vectors: DataFrame, queries: DataFrame, k: int = 5, id: str = "vec_id", vector: str = "embedding", scale: int = 256) -> DataFrame:
    """(query_id, rank, vec_id, score): the k greatest integer inner products of each query row with all others."""
    spark = vectors.sparkSession
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-vectors.count() // SHARE))
    pack = "ids binary, values binary, width int"
    candidates = quantised(vectors, id, vector, scale).mapInArrow(_blocks, pack)
    candidates = candidates.select("ids", "values", "width", F.lit(False).alias("asks"), F.pmod(F.xxhash64("ids"), F.lit(parts)).cast("int").alias("part"))
    asked = quantised(queries, id, vector, scale).mapInArrow(_blocks, pack)
    asked = asked.select("ids", "values", "width", F.lit(True).alias("asks"), F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"))
    met = candidates.unionByName(asked).repartition(parts, "part").sortWithinPartitions("part", "width", "asks")
    found = met.mapInArrow(_search(k), "query_id bigint, vec_id bigint, score bigint")
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op3_metric_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return top_products(rows, rows.where("vec_id % 50 = 0"))


OP3_SQL = """
with v as (select vec_id, list_transform(embedding, lambda x: cast(floor(256 * cast(x as double)) as bigint)) as v from embeddings
 where embedding is not null and len(embedding) > 0 and vec_id is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
p as (select q.vec_id as query_id, c.vec_id, cast(list_dot_product(cast(q.v as double[]), cast(c.v as double[])) as bigint) as score
 from v q join v c on q.vec_id % 50 = 0 and q.vec_id <> c.vec_id and len(q.v) = len(c.v)),
r as (select *, cast(row_number() over (partition by query_id order by score desc, vec_id) as integer) as rank from p)
select query_id, rank, vec_id, score from r where rank <= 5
"""
