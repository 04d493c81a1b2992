"""Repetition by suffix arrays: maximal repeated word sequences of a text, their union and the longest.

The words of many texts are sorted as one suffix array by prefix doubling; first ranks hold the text's number,
so no repeat crosses texts, and only suffixes still tied are sorted again. Longest common prefixes of
neighbours follow from the ranks kept at each doubling. The deepest LCP interval around a suffix is the longest
repeat that starts there; intervals of `least` words or more are united into covered words.

Defined results: a null or empty text has no words and fails the base rules; texts are handled whole, in
parts of bounded size (one text at least); repeated rows keep results of their own; an empty table gives an
empty one; only the id and text columns are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ..session import table
from .batches import chunks

#: Limits of the verdict: repeats count from `LEAST` words, may cover this share of the words (per cent), and be this long.
LEAST, MOST_COVERED, MOST_WORDS = 5, 40, 50
#: Limits of the base rules.
BASE_WORDS, BASE_WINDOW, BASE_SHARE = 50, 3, 50
SYMBOLS = "#*$%&|<>"
SPACES = " \t\n\x0b\x0c\r"


def longest_repeats(words: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """For each position of the concatenated texts, how many words from it on are found again in its text.

    words: numbers that are equal only for equal words of one text; ends: where the text of each position ends.
    """
    n = len(words)
    if n < 2:
        return np.zeros(n, np.int64)
    _, inverse, sizes = np.unique(words, return_inverse=True, return_counts=True)
    rank = (np.cumsum(sizes) - sizes)[inverse]
    levels = [rank]
    active = np.flatnonzero(sizes[inverse] > 1)
    step = 1
    while len(active):
        one = rank[active]
        nxt = active + step
        inside = nxt < ends[active]
        two = np.where(inside, rank[np.minimum(nxt, n - 1)], -1)
        order = np.argsort(one * np.int64(n + 1) + two + 1, kind="stable")
        active, one, two = active[order], one[order], two[order]
        new_one = np.concatenate([[True], one[1:] != one[:-1]])
        new_two = new_one | np.concatenate([[True], two[1:] != two[:-1]])
        at = np.arange(len(active))
        group = np.maximum.accumulate(np.where(new_one, at, 0))
        inner = np.maximum.accumulate(np.where(new_two, at, 0))
        rank = rank.copy()
        rank[active] = one + inner - group
        levels.append(rank)
        starts = np.flatnonzero(new_two)
        alone = np.diff(np.append(starts, len(active))) == 1
        active = active[~np.repeat(alone, np.diff(np.append(starts, len(active))))]
        step *= 2
    order = np.empty(n, np.int64)
    order[rank] = np.arange(n)
    near = np.flatnonzero(levels[0][order[1:]] == levels[0][order[:-1]])
    left, right = order[near].copy(), order[near + 1].copy()
    common = np.zeros(len(near), np.int64)
    for k in range(len(levels) - 1, -1, -1):
        ok = (left < n) & (right < n)
        same = np.zeros(len(near), bool)
        same[ok] = levels[k][left[ok]] == levels[k][right[ok]]
        # a suffix that has ended lies in the next text, whose ranks differ from those of this one
        common += same * (1 << k)
        left += same * (1 << k)
        right += same * (1 << k)
    longest = np.zeros(n, np.int64)
    np.maximum.at(longest, order[near], common)
    np.maximum.at(longest, order[near + 1], common)
    return longest


def covered(longest: np.ndarray, least: int, width: np.ndarray | int, n: int) -> np.ndarray:
    """Which positions lie in the union of [p, p + width) over all p whose repeat has `least` words or more."""
    p = np.flatnonzero(longest >= least)
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, p, 1)
    np.add.at(edge, p + (width[p] if isinstance(width, np.ndarray) else width), -1)
    return np.cumsum(edge[:n]) > 0


def measure(texts: list[str], least: int = LEAST) -> dict[str, list]:
    """Counts of each text: words, characters, symbols, duplicate lines, repeated and covered words, longest repeat."""
    out: dict[str, list] = {k: [] for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines")}
    ids, sizes, base = [], [], 0
    for t in texts:
        words = t.encode().split()
        known: dict[bytes, int] = {}
        ids.append(np.fromiter((known.setdefault(w, len(known)) for w in words), np.int64, len(words)) + base)
        base += len(known)
        sizes.append(len(words))
        out["n_words"].append(len(words))
        out["word_chars"].append(len(t) - sum(map(t.count, SPACES)))
        out["n_symbols"].append(sum(map(t.count, SYMBOLS)))
        lines = t.split("\n")
        extra = 0
        if len(lines) > 1 and len(set(lines)) < len(lines):
            full = [x for x in lines if x.strip(SPACES)]
            extra = len(full) - len(set(full))
        out["n_dup_lines"].append(extra)
    size = np.array(sizes, np.int64)
    stops = np.cumsum(size)
    n = int(stops[-1]) if len(stops) else 0
    longest = longest_repeats(np.concatenate(ids) if ids else np.zeros(0, np.int64), np.repeat(stops, size))
    bounds = np.concatenate([[0], stops])

    def per_text(flags):
        total = np.concatenate([[0], np.cumsum(flags)])
        return (total[bounds[1:]] - total[bounds[:-1]]).tolist()

    out["n_repeat_words"] = per_text(covered(longest, BASE_WINDOW, BASE_WINDOW, n))
    out["n_covered_words"] = per_text(covered(longest, least, longest, n))
    out["longest_repeat"] = [int(longest[a:b].max()) if b > a else 0 for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
    return out


FIELDS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_covered_words", "longest_repeat"]


def repetition(docs: DataFrame, id: str = "doc_id", text: str = "text", least: int = LEAST, most_covered: int = MOST_COVERED, most_words: int = MOST_WORDS) -> DataFrame:
    """The id column with the measures and `base_failed` and `kept`."""

    def run(batches):
        for batch in batches:
            for part, texts in chunks(batch, text):
                m = measure(texts, least)
                failed = [w < BASE_WORDS or 100 * r > BASE_SHARE * w for w, r in zip(m["n_words"], m["n_repeat_words"], strict=True)]
                kept = [not f and 100 * c <= most_covered * w and k <= most_words for f, c, w, k in zip(failed, m["n_covered_words"], m["n_words"], m["longest_repeat"], strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(id), *(pa.array(m[f], pa.int64()) for f in FIELDS), pa.array(failed, pa.bool_()), pa.array(kept, pa.bool_())], names=[id, *FIELDS, "base_failed", "kept"])

    kind = docs.schema[id].dataType.simpleString()
    return docs.select(id, text).mapInArrow(run, f"{id} {kind}, " + ", ".join(f"{f} bigint" for f in FIELDS) + ", base_failed boolean, kept boolean")


def op2_repetition(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repetition(table(spark, sf_dir, "documents")).drop("longest_repeat")


OP2_SQL = rf"""
with d as (select row_number() over () as r, doc_id, coalesce(text, '') as t from documents),
w as (select r, doc_id, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') as ws from d),
u as (select r, list_transform(ws, lambda x: hash(x)) as hs, len(ws) as n from w where len(ws) > 0),
g as (select r, n, k, unnest(range(1, n - k + 2)) as p, hs from u, (values ({BASE_WINDOW}), ({LEAST}), ({MOST_WORDS + 1})) as z(k) where n >= k),
h as (select r, k, p, count(*) over (partition by r, k, md5(cast(hs[p:p+k-1] as varchar))) as c from g),
s as (select distinct r, k, unnest(range(p, p + k)) as q from h where c > 1),
c as (select r, count(*) filter (k = {BASE_WINDOW}) as n_repeat_words, count(*) filter (k = {LEAST}) as n_covered_words, count(*) filter (k = {MOST_WORDS + 1}) as too_long from s group by r),
l as (select r, sum(c - 1) as n_dup_lines from (select r, x, count(*) as c from (select r, unnest(string_split(t, chr(10))) as x from d) where regexp_matches(x, '[^\x20\x09-\x0D]') group by r, x) group by r),
m as (select doc_id, cast(len(ws) as bigint) as n_words, cast(length(regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g')) as bigint) as word_chars,
 cast(length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) as bigint) as n_symbols, cast(coalesce(n_dup_lines, 0) as bigint) as n_dup_lines,
 coalesce(n_repeat_words, 0) as n_repeat_words, coalesce(n_covered_words, 0) as n_covered_words, coalesce(too_long, 0) as too_long
 from w left join c using (r) left join l using (r))
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_covered_words,
 n_words < {BASE_WORDS} or 100 * n_repeat_words > {BASE_SHARE} * n_words as base_failed,
 not (n_words < {BASE_WORDS} or 100 * n_repeat_words > {BASE_SHARE} * n_words) and 100 * n_covered_words <= {MOST_COVERED} * n_words and too_long = 0 as kept from m
"""
