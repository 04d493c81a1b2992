"""Arrow batches in Python workers: cut to a bounded number of characters, so memory follows the longest text."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc

PART_BYTES = 2 << 20


def chunks(batch: pa.RecordBatch, text: str, limit: int = PART_BYTES) -> Iterator[tuple[pa.RecordBatch, list[str]]]:
    """Slices of the batch of about `limit` bytes of text each (one text at least), with the texts, nulls as empty."""
    column = batch.column(batch.schema.get_field_index(text))
    sizes = pc.fill_null(pc.binary_length(column), 0).to_pylist()
    start = total = 0
    for i, n in enumerate(sizes):
        if total and total + n > limit:
            yield batch.slice(start, i - start), [x or "" for x in column.slice(start, i - start).to_pylist()]
            start, total = i, 0
        total += n + 1
    if start < len(sizes):
        yield batch.slice(start), [x or "" for x in column.slice(start).to_pylist()]


class Kept(dict):
    """Values computed when first asked for, in two generations of about `limit` bytes each; keys over 64 long are not kept.

    A full generation becomes the old one, from which what is asked for again comes back, so that common keys stay.
    """

    ENTRY = 200  # bytes of an entry and the two objects' heads, measured

    def __init__(self, make, limit: int = 48 << 20):
        super().__init__()
        self.make, self.limit, self.held, self.old = make, limit, 0, {}

    def __missing__(self, key):
        found = self.old.get(key)
        if found is None:
            found = self.make(key)
        if len(key) <= 64:
            self.held += self.ENTRY + len(key) + len(found)
            if self.held > self.limit:
                self.old = dict(self)
                self.clear()
                self.held = 0
            self[key] = found
        return found
