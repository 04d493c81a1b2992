"""HyperCube joins: shares of cells for each join variable, each relation sent to the cells that agree with its hashes.

Every complete valuation meets in exactly one cell, so results need no deduplication. `choose_shares` works on sizes
only, on the driver.
"""

from __future__ import annotations

import heapq
from functools import reduce
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def choose_shares(sizes: dict[str, int], variables: dict[str, list[str]], cells: int) -> dict[str, int]:
    """Shares by join variable with the least rows sent; variables: the join variables of each relation."""
    names = sorted({v for vs in variables.values() for v in vs})
    best = None
    for shares in product(range(1, cells + 1), repeat=len(names)):
        if reduce(int.__mul__, shares, 1) > cells:
            continue
        by = dict(zip(names, shares, strict=True))
        sent = sum(n * reduce(int.__mul__, (by[v] for v in names if v not in variables[r]), 1) for r, n in sizes.items())
        load = sum(n / reduce(int.__mul__, (by[v] for v in variables[r]), 1) for r, n in sizes.items())
        if best is None or (load, sent) < best[0]:
            best = (load, sent), by
    return best[1]


def dealt_to_cells(df: DataFrame, keys: dict[str, str], shares: dict[str, int]) -> DataFrame:
    """The frame with `cell_id`: hashed coordinates of the variables it has (variable -> column), all of the others."""
    cell = F.lit(0)
    for v, n in sorted(shares.items()):
        if v in keys:
            at = F.pmod(F.xxhash64(keys[v]), F.lit(n)).cast("int")
        else:
            name = f"__c_{v}"
            df = df.withColumn(name, F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
            at = F.col(name)
        cell = cell * n + at
    out = df.withColumn("cell_id", cell)
    return out.drop(*(f"__c_{v}" for v in shares))


def hypercube_join(relations: list[tuple[DataFrame, dict[str, str]]], shares: dict[str, int]) -> DataFrame:
    """Natural join of the relations on their variables (columns are renamed to them), cell by cell."""
    now = None
    seen: set[str] = set()
    for df, keys in relations:
        part = dealt_to_cells(df, keys, shares).withColumnsRenamed({c: v for v, c in keys.items()})
        if now is None:
            now = part
        else:
            now = now.join(part, ["cell_id", *sorted(seen & set(keys))])
        seen |= set(keys)
    return now


def cell_load(df: DataFrame) -> DataFrame:
    """Rows of each cell."""
    return df.groupBy("cell_id").agg(F.count("*").alias("n"))


def unit_costs(left: DataFrame, right: DataFrame, key: str, blocks: int = 16) -> DataFrame:
    """(cell_id, cost): pairs that each block of key values will make, from the two histograms."""
    a, b = (d.groupBy(key).agg(F.count("*").alias(n)) for d, n in ((left, "x"), (right, "y")))
    return a.join(b, key).groupBy(F.pmod(F.xxhash64(key), F.lit(blocks)).alias("cell_id")).agg(F.sum(F.expr("x * y")).alias("cost"))


def pack_units(costs: dict[int, int], workers: int) -> list[list[int]]:
    """Longest first, each unit to the least loaded worker."""
    heap = [(0, w) for w in range(workers)]
    out: list[list[int]] = [[] for _ in range(workers)]
    for unit, cost in sorted(costs.items(), key=lambda x: (-x[1], x[0])):
        load, w = heapq.heappop(heap)
        out[w].append(unit)
        heapq.heappush(heap, (load + cost, w))
    return out
