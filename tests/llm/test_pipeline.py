import random

import numpy as np
import pytest

from hybridclean.llm import language_id, line_dedup, near_copies, personal_data, quality, simhash

corpus_pipeline = pytest.importorskip("corpus_pipeline")
COLUMNS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def documents(spark, rows, extra=""):
    names = [x.split()[0] for x in extra.split(", ") if x]
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), *["own"] * len(names)) for i, t in rows], COLUMNS + "".join(f", {x}" for x in extra.split(", ") if x))


def prose(rng, n):
    return " ".join(rng.choice("the of and cat dog sat on mat runs over hill red blue when then where".split()) + str(rng.randrange(90)) for _ in range(n))


def odd(spark, extra=""):
    rng = random.Random(2)
    same = prose(rng, 40)
    return documents(spark, [(1, None), (2, ""), (3, "word " * 20_000), (4, same), (4, same), (None, same), (5, " \n "), (None, None), (6, prose(rng, 30))], extra)


CLASHES = "score string, lang_pred string, n_lines string, n_dropped string, pii string, group_id string, label string, node string, h string"


def test_stages_handle_odd_rows_and_clashing_columns(spark):
    docs = odd(spark, CLASHES)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, "")
        assert out.columns == docs.columns, name
        rows = out.collect()
        assert all(r.score == r.pii == r.h == "own" for r in rows), name
        assert stage(spark, docs.where("false"), "").count() == 0, name
        if name in ("line_dedup", "personal_data"):
            assert len(rows) == 9
    pieces = corpus_pipeline.packing_stage(spark, docs, "")
    assert {r.doc_id for r in pieces.collect()} == {1, 2, 3, 4, 5, 6, None}
    assert corpus_pipeline.packing_stage(spark, docs.where("false"), "").count() == 0


def test_copies_stage_keeps_one_row_of_each_group(spark):
    rng = random.Random(3)
    a, b = prose(rng, 60), prose(rng, 60)
    docs = documents(spark, [(1, a), (1, a), (2, a), (None, a), (None, a), (None, b), (None, b), (7, prose(rng, 50)), (7, prose(rng, 50))])
    kept = sorted((r.doc_id or 0, r.text) for r in corpus_pipeline.copies_stage(spark, docs, "").collect())
    assert len(kept) == 4 and (1, a) in kept and (0, b) in kept and sum(i == 7 for i, _ in kept) == 2


def test_language_stage_rejects_what_has_no_language(spark):
    docs = documents(spark, [(i, "the cat sat on the mat" if i % 3 else "12 34 !!") for i in range(60)])
    assert {r.doc_id for r in corpus_pipeline.language_stage(spark, docs, "").collect()} == {i for i in range(60) if i % 3}


def groups_by_force(rows, words=5, similar=0.8):
    sets = [set(map(bytes, simhash.shingles_of(simhash.words_of(t), words))) for t in rows]
    label = list(range(len(rows)))

    def find(x):
        while label[x] != x:
            x = label[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and both >= similar * (len(sets[i]) + len(sets[j]) - both) and find(i) != find(j):
                label[max(find(i), find(j))] = min(find(i), find(j))
    return [find(i) for i in range(len(rows))]


def test_near_copies_recall_on_a_template(spark):
    """Texts on one template lie just under the similarity; planted copies just over it must be found among them."""
    rng = random.Random(5)
    template = [f"t{k}" for k in range(300)]
    rows = []
    for k in range(120):
        own = template[:265] + [f"x{k}_{m}" for m in range(35)]
        rows.append(" ".join(own))
        if k % 4 == 0:
            near = own.copy()
            at = rng.randrange(5, 255)
            near[at : at + rng.choice([5, 18, 24])] = [f"y{k}"]
            rows.append(" ".join(near))
    for _ in range(40):
        n = rng.randrange(8, 60)
        base = [rng.choice(template) + str(rng.randrange(50)) for _ in range(n)]
        near = base.copy()
        near[rng.randrange(n)] = "zz"
        rows += [" ".join(base), " ".join(near)]
    docs = spark.createDataFrame(list(enumerate(rows)), "doc_id bigint, text string")
    got = {r.doc_id: r.group_id for r in near_copies.copy_groups(docs).collect()}
    assert [got[i] for i in range(len(rows))] == groups_by_force(rows)


def test_fingerprint_bits_against_counting(spark):
    import xxhash

    for t in ("", "one", "a b c", "A b\tc d a b c d " * 3, "é ü 中 " * 7):
        words = [w for w in t.translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")).split()]
        found = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] if len(words) > 3 else [" ".join(words)] * bool(words)
        h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in found]
        want = sum(1 << bit for bit in range(64) if 2 * sum(x >> bit & 1 for x in h) > len(h)) if h else 0
        assert simhash.text_fingerprint(t, 3) & (2**64 - 1) == want


def test_samples_shrink_with_the_rows():
    assert language_id.hash_below(1000, 500) == 2**63 - 1
    share = (language_id.hash_below(1000, 10**13) + 2**63) / 2**64
    assert abs(share * 10**13 - 1000) < 1


def test_learned_operators_on_odd_rows(spark):
    docs = odd(spark, "score string, held_out string")
    model = language_id.fit(docs)
    got = language_id.predict(docs.select("doc_id", "text"), model).collect()
    assert len(got) == 9 and all(0 <= r.score <= 1 for r in got) and len({r.lang_pred for r in got if r.doc_id == 4}) == 1
    net = quality.fit(docs, spark.createDataFrame([(4, 1), (6, 0), (None, 1)], "doc_id bigint, quality int"))
    assert sum(1 for r in quality.predict(docs, net).collect() if 0 <= r.score <= 1) == 9


def test_personal_data_recall_by_kind(spark):
    planted = {
        "email": ["mail jo@site.org now", "<a.b@c.co.uk>", "x_y%z@a-b.net."],
        "ip": ["from 192.168.0.1:80", "(8.8.8.8)"],
        "card": ["card 4111111111111111", "5500 0000 0000 0004"],
        "phone": ["+44 20 7946 0958", "call +1-202-555-0143!"],
        "iban": ["DE89370400440532013000", "FR14 2004 1010 0505 0001 3M02 606"],
    }
    rows = [(k, t) for k, ts in planted.items() for t in ts]
    docs = spark.createDataFrame([(i, t) for i, (_, t) in enumerate(rows)], "doc_id bigint, text string")
    found = {r.doc_id: {s.kind for s in r.pii} for r in personal_data.find_personal(docs).collect()}
    missed = [rows[i] for i in range(len(rows)) if rows[i][0] not in found[i]]
    assert not missed


def test_line_dedup_odd_rows(spark):
    docs = odd(spark, "at string, k1 string, rep string")
    out = line_dedup.dedup_lines(docs, whole=True).collect()
    assert len(out) == 9 and {r.at for r in out} == {"own"}
    assert sum(r.text is None for r in out) == 2


def test_near_copies_shuffle_no_texts_but_those_to_verify(spark, monkeypatch):
    rows = [(i, " ".join(f"w{i}x{j}" for j in range(60)), i % 3) for i in range(30)]
    rows += [(100, rows[0][1] + " more", 1), (7, rows[7][1], 5), (7, rows[7][1], 0), (None, rows[4][1], 0), (None, None, 1), (None, None, 0)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, n int")
    tables, stored = [], near_copies.stored
    monkeypatch.setattr(near_copies, "stored", lambda df: tables.append(stored(df)) or tables[-1])
    monkeypatch.setattr(near_copies, "discard", lambda *gone: None)
    out = near_copies.without_copies(docs)
    got = sorted((-1 if r.doc_id is None else r.doc_id, r.n) for r in out.collect())
    assert got == sorted([(i, 0 if i == 7 else i % 3) for i in range(30)] + [(-1, 0)])
    assert [t.count() for t in tables if t.columns == ["node", "t"]][0] == 2
    plan = out._jdf.queryExecution().sparkPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan


def test_bits_of_equal_sketches_are_equal():
    h = np.arange(1, 500, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    assert (near_copies.sketch_of(h) == near_copies.sketch_of(h[::-1].copy())).all()
