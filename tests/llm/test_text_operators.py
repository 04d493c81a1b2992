import random
import re
from collections import Counter

import numpy as np
from hybridclean import _tokenizer_assets
import pytest

from hybridclean.llm import byte_bpe, language_id, line_dedup, metric_search, near_copies, packing, personal_data, quality, repetition, simhash, url_rules

WORD_PATH = _tokenizer_assets.path("word_bpe_49k.json")
BYTE_PATH = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
ALPHABET = list(" \n\t\u0085\xa0'''stremvldaZé3٣²!?.-_́\U0001f600中\x1c\x00Σ")
LONG = "word " * 30_000


def texts(spark, rows):
    return spark.createDataFrame(list(enumerate(rows)), "doc_id bigint, text string")


def odd(spark):
    """Null, empty, very long, tied and repeated rows, a null id, and columns with clashing names."""
    rows = [(1, None), (2, ""), (3, LONG), (4, "same text here for all of us"), (4, "same text here for all of us"), (None, "same text here for all of us"), (5, " \n ")]
    return spark.createDataFrame([(a, b, "x", "y", 1) for a, b in rows], "doc_id bigint, text string, words string, fp string, n int").select("doc_id", "text", "words", "fp", "n")


def empty(spark):
    return spark.createDataFrame([], "doc_id bigint, text string, lang string")


def test_byte_bpe_is_what_the_library_gives():
    import base64

    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(BYTE_PATH, "rb"))}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rng, m = random.Random(1), byte_bpe.merger(BYTE_PATH)
    rows = ["", "'s", "a  b", "\n's", " ' s", "x" * 500, *("".join(rng.choice(ALPHABET) for _ in range(rng.randint(0, 40))) for _ in range(800))]
    for t, (data, first, last) in zip(rows, byte_bpe.split_texts(rows), strict=True):
        ids = byte_bpe.encode_text(data, first, last, m)
        assert ids == library.encode_ordinary(t)
        assert m.decode(ids) == t.encode()


def test_byte_bpe_odd_rows(spark):
    got = byte_bpe.round_trip(odd(spark), BYTE_PATH).collect()
    assert len(got) == 7 and next(r.n_tokens for r in got if r.doc_id == 1) == 0
    ids = byte_bpe.encode(texts(spark, ["one two"]), BYTE_PATH).first()
    assert ids.offsets[0] == 0 and len(ids.offsets) == len(ids.ids)
    assert byte_bpe.round_trip(empty(spark), BYTE_PATH).count() == 0


def test_word_tokenizer_keeps_words_once_for_all_cases():
    t = packing.WordTokenizer(WORD_PATH)
    for text in ("Heat heat HEAT heat, Heat,", "\u00c9t\u00e9 \u00e9t\u00e9 E\u0301te\u0301", "\u03a3\u0391\u03a3 \u03c3\u03b1\u03c2 'S 's''", "caf\u00e9\u00e9 12x\u0663 \u0130\u0131"):
        assert t.ids(text) == t.whole.encode(text, add_special_tokens=False).ids
    assert {"heat", "heat,", ",", "\u00e9t\u00e9"} <= set(t.words) and not {"Heat", "HEAT", "Heat,", "\u00c9t\u00e9"} & set(t.words)


def test_word_tokenizer_and_packing(spark):
    t, rng = packing.word_tokenizer(WORD_PATH), random.Random(3)
    for _ in range(500):
        s = "".join(rng.choice(ALPHABET) for _ in range(rng.randint(0, 40)))
        assert t.ids(s) == t.whole.encode(s, add_special_tokens=False).ids
    for lengths, cap in (([rng.randint(1, 64) for _ in range(500)], 64), ([4095] * 5 + [1] * 5, 4096), ([], 64)):
        plan = packing.plan_sequences(dict(Counter(lengths)), cap)
        assert all(sum(k) <= cap for k, _ in plan)
        assert sum((Counter({x: c * n for x, c in Counter(k).items()}) for k, n in plan), Counter()) == Counter(lengths)
    got = packing.pack_documents(odd(spark), WORD_PATH).toPandas()
    assert (got.groupby("sequence_id").length.sum() <= packing.CAPACITY).all()
    for _, g in got.sort_values("offset").groupby("sequence_id"):
        assert g.offset.tolist() == [0, *g.length.cumsum().tolist()[:-1]]
    assert got[got.doc_id == 3].sort_values("piece").start.tolist() == list(range(0, 30_001, 4096))
    assert packing.pack_documents(empty(spark), WORD_PATH).count() == 0


def test_simhash_groups(spark):
    rng = np.random.default_rng(0)
    base = rng.integers(-(2**63), 2**63 - 1, 40)
    fps = np.concatenate([base, base ^ np.int64(3), base[:10] ^ np.int64(-(2**63)), base[:5] ^ np.int64(31), base[:3]])
    ids = rng.permutation(len(fps)).tolist()
    got = {r.doc_id: r.component_id for r in simhash.near_groups(spark.createDataFrame(list(zip(ids, fps.tolist(), strict=True)), "doc_id bigint, fp bigint")).collect()}
    parent = {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(fps)):
        for b in range(a):
            if ((int(fps[a]) ^ int(fps[b])) & (2**64 - 1)).bit_count() <= 2 and find(ids[a]) != find(ids[b]):
                parent[max(find(ids[a]), find(ids[b]))] = min(find(ids[a]), find(ids[b]))
    assert got == {i: find(i) for i in ids}


def test_simhash_odd_rows(spark):
    got = simhash.near_groups(simhash.fingerprints(odd(spark))).collect()
    by = {(r.doc_id, r.fp): r.component_id for r in got}
    assert len(got) == 7 and by[1, 0] == by[2, 0] == by[5, 0] == 1
    assert simhash.near_groups(simhash.fingerprints(empty(spark))).count() == 0


def test_near_copies(spark):
    rng = random.Random(4)
    words = [f"w{i}" for i in range(400)]
    base = [rng.choice(words) for _ in range(120)]
    near = base.copy()
    near[50] = "other"
    far = base[:60] + [rng.choice(words) for _ in range(60)]
    docs = texts(spark, [" ".join(base), " ".join(near), " ".join(far), "", None, " ".join(base)])
    got = {r.doc_id: r.group_id for r in near_copies.copy_groups(docs).collect()}
    assert got == {0: 0, 1: 0, 2: 2, 3: 3, 4: 3, 5: 0}
    assert near_copies.copy_groups(empty(spark)).count() == 0


def test_near_copies_repeated_passage(spark):
    rng = random.Random(14)
    rows = []
    for _ in range(8):
        base = [f"w{rng.randrange(5000)}" for _ in range(1000)]
        rows += [" ".join(base), " ".join(base + base[100:120] * 40)]
    got = {r.doc_id: r.group_id for r in near_copies.copy_groups(texts(spark, rows)).collect()}
    assert got == {i: i - i % 2 for i in range(16)}


def test_repetition_against_brute_force(spark):
    rng = random.Random(5)
    rows = [" ".join(rng.choice("abc"[: rng.randint(1, 3)]) for _ in range(rng.randint(0, 40))) for _ in range(60)]
    m = repetition.measure(rows, 5)
    for k, t in enumerate(rows):
        w = t.split()
        longest = [max((next((n for n in range(len(w)) if max(i, j) + n >= len(w) or w[i + n] != w[j + n]), 0) for j in range(len(w)) if i != j), default=0) for i in range(len(w))]
        assert m["longest_repeat"][k] == max(longest, default=0)
        assert m["n_covered_words"][k] == len({q for p, n in enumerate(longest) if n >= 5 for q in range(p, p + n)})
        assert m["n_repeat_words"][k] == len({q for p, n in enumerate(longest) if n >= 3 for q in range(p, p + 3)})
    got = {r.doc_id: r for r in repetition.repetition(odd(spark)).collect()}
    assert got[1].n_words == 0 and got[1].base_failed and not got[3].kept
    assert repetition.repetition(empty(spark)).count() == 0


def test_metric_search(spark):
    rng = np.random.default_rng(2)
    v = rng.integers(-3, 4, (300, 4)) / 256
    rows = [(i, x.tolist()) for i, x in enumerate(v)] + [(300, None), (301, [1.0, None, 0.0, 0.0]), (302, [float("nan")] * 4), (303, []), (304, [1.0]), (None, [0.0] * 4)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got: dict = {}
    for r in metric_search.top_products(df, df.where("vec_id % 50 = 0")).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    q = np.floor(v * 256).astype(int)
    for i in range(0, 300, 50):
        want = sorted(((-int(q[i] @ q[j]), j) for j in range(300) if j != i))[:5]
        assert sorted(got[i]) == [(k + 1, j, -s) for k, (s, j) in enumerate(want)]
    assert set(got) == set(range(0, 300, 50))
    assert metric_search.top_products(df.where("false"), df.where("false")).count() == 0


def test_personal_data(spark):
    rows = ["write to ann.b+c@mail.example.com, now", "ip 10.0.0.255 and 1.2.3.256", "pay 4111 1111-1111 1111 or 4111111111111112", "tel +1 (555) 555-1234.", "iban GB82WEST12345698765432", None, "", "token = 0123456789abcdef0123456789abcdef", "é😀 a@b.cd"]
    got = {r.doc_id: [(s.kind, s.start, s.end) for s in r.pii] for r in personal_data.find_personal(texts(spark, rows)).collect()}
    assert got[0] == [("email", 9, 33)] and got[1] == [("ip", 3, 13)] and got[2] == [("card", 4, 23)]
    assert got[3] == [("phone", 4, 21)] and ("iban", 5, 27) in got[4] and got[5] == got[6] == []
    assert got[7] == [("secret", 8, 40)] and got[8] == [("email", 3, 9)]
    masked = {r.doc_id: r.text for r in personal_data.redact(texts(spark, rows)).collect()}
    assert masked[0] == "write to <email>, now" and masked[5] is None and masked[8] == "é😀 <email>"
    long = texts(spark, ["1" * 60_000 + " " + "a." * 30_000 + "@ " + "x@y.zz " * 300])
    assert len([s for s in personal_data.find_personal(long).first().pii if s.kind == "email"]) == 300


def test_url_rules(spark):
    urls = [None, "no scheme", "http://a.net/", "HTTP://X.Example.NET/en/1?q", "https://example.com/de/", "https://sub.example.com/de", "http://fr.org/fr/x", "http://org/fr/#a", "http://net", "http://notexample.com/de/"]
    df = spark.createDataFrame([(i, u, "clash") for i, u in enumerate([*urls, urls[2]])], "page_id bigint, url string, host string")
    got = {r.page_id: (r.rule, r.verdict) for r in url_rules.judge_urls(df).collect()}
    none = (None, "allow")
    assert [got[i] for i in range(11)] == [none, none, ("net/", "block"), ("example.net/en/", "allow"), ("example.com/de/", "block"), none, ("org/fr/", "allow"), ("org/fr/", "allow"), none, none, ("net/", "block")]
    with pytest.raises(ValueError):
        url_rules.judge_urls(df, [("block", "x.com", "/no-slash")])
    assert url_rules.judge_urls(df.where("false")).count() == 0


def test_line_dedup(spark):
    rng = random.Random(6)
    words = [f"w{i}" for i in range(300)]
    long = [rng.choice(words) for _ in range(80)]
    changed = long.copy()
    changed[10] = "zz"
    unique = [" ".join(rng.choice(words) for _ in range(30)) for _ in range(6)]
    rows = ["\n".join([unique[0], " ".join(long), "short line"]), "\n".join([" ".join(long).upper() + "!", unique[1], "short line"]), "\n".join([unique[2], unique[1]]), None, ""]
    got = {r.doc_id: r for r in line_dedup.dedup_lines(texts(spark, rows)).collect()}
    assert got[0].text == rows[0] and got[1].text == "\n".join([unique[1], "short line"]) and got[2].text == unique[2]
    assert got[3].text is None and got[3].n_lines == 0 and got[4].text == "" and got[4].n_lines == 1
    assert line_dedup.dedup_lines(empty(spark)).count() == 0


def test_line_dedup_null_and_repeated_ids(spark):
    rng = random.Random(16)
    a, b, c, d, e, f = (" ".join(f"w{rng.randrange(9000)}" for _ in range(20)) for _ in range(6))
    rows = [(None, f"{a}\n{b}"), (None, f"{c}\n{b}"), (None, f"{a}\n{d}"), (7, f"{e}\n{a}"), (7, f"{f}\n{c}"), (7, f"{f}\n{c}")]
    got = line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    left = Counter(line for r in got for line in r.text.split("\n") if line)
    assert left == {a: 1, b: 1, c: 1, d: 1, e: 1, f: 2}
    assert all(r.n_lines == 2 and r.n_dropped == 2 - len([x for x in r.text.split("\n") if x]) for r in got)
    assert line_dedup.dedup_lines(odd(spark)).count() == 7


def test_line_dedup_shifted_long_line_and_long_token(spark):
    rng = random.Random(18)
    base = [f"w{int(rng.paretovariate(0.6))}" for _ in range(5000)]
    other = [f"v{int(rng.paretovariate(0.6))}" for _ in range(200)]
    docs = texts(spark, [" ".join(base), " ".join(rng.choices(base, k=100) + base), " ".join(other), " ".join(other[:-1] + ["x" * 2000])])
    prints = {r.doc: r.fp for r in line_dedup.simhashes(docs, "doc_id", "text").collect()}
    assert all(((prints[a] ^ prints[a + 1]) & (2**64 - 1)).bit_count() <= line_dedup.RADIUS for a in (0, 2))
    got = {r.doc_id: r.n_dropped for r in line_dedup.dedup_lines(docs).collect()}
    assert got == {0: 0, 1: 1, 2: 0, 3: 1}


def test_line_dedup_whole_recall_against_brute_force(spark):
    rng = random.Random(20)
    words = [f"w{i}" for i in range(2000)]
    lines = []
    for n in [*range(5, 26), 30, 39, 44, 60]:
        for edits in {1, n // 5, n // 5 + 1}:
            base = [rng.choice(words) for _ in range(n)]
            near = base.copy()
            for _ in range(edits):
                at = rng.randrange(len(near))
                near[at : at + 1] = rng.choice([[rng.choice(words)], [], [near[at], rng.choice(words)]])
            lines += [base, near]
    lines = [x for x in dict.fromkeys(map(tuple, lines)) if len(x) >= 5]
    rng.shuffle(lines)

    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a):
            last, row = row, [i + 1]
            for j, y in enumerate(b):
                row.append(min(last[j + 1] + 1, row[j] + 1, last[j] + (x != y)))
        return row[-1]

    parent = list(range(len(lines)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(lines)):
        for b in range(a):
            if set(lines[a]) & set(lines[b]) and 5 * distance(lines[a], lines[b]) <= max(len(lines[a]), len(lines[b])) and find(a) != find(b):
                parent[max(find(a), find(b))] = min(find(a), find(b))
    kept = {r.doc_id for r in line_dedup.dedup_lines(texts(spark, [" ".join(x) for x in lines]), whole=True).where("n_dropped = 0").collect()}
    assert kept == {x for x in range(len(lines)) if find(x) == x} and len(kept) < len(lines)


def test_line_dedup_deals_buckets_in_passes(spark, monkeypatch):
    rng = random.Random(21)
    lines = []
    for _ in range(20):
        base = [f"w{rng.randrange(300)}" for _ in range(rng.randrange(5, 30))]
        lines += [base, [*base[:2], "other", *base[3:]], [*base, "more"]]
    docs = texts(spark, [" ".join(x) for x in lines])
    one = sorted(map(tuple, line_dedup.dedup_lines(docs, whole=True).collect()))
    dealt, stored = [], line_dedup.stored
    monkeypatch.setattr(line_dedup, "stored", lambda df: dealt.append(df.columns) or stored(df))
    monkeypatch.setattr(line_dedup, "ONE_PASS", 10)
    assert sorted(map(tuple, line_dedup.dedup_lines(docs, whole=True).collect())) == one
    assert dealt.count(["bucket", "own", "src", "dst"]) == line_dedup.PASSES and sum(r[-1] for r in one) >= 20


def test_line_dedup_long_runs_in_narrow_buckets(spark, monkeypatch):
    rng = random.Random(22)
    lines = []
    for _ in range(20):
        base = [f"w{rng.randrange(300)}" for _ in range(rng.randrange(5, 40))]
        lines += [base, [*base[:2], "other", *base[3:]], [*base, "more"]]
    docs = texts(spark, [" ".join(x) for x in lines])
    one = sorted(map(tuple, line_dedup.dedup_lines(docs, whole=True).collect()))
    kinds, stored = [], line_dedup.stored
    monkeypatch.setattr(line_dedup, "stored", lambda df: kinds.append(dict(df.dtypes)) or stored(df))
    monkeypatch.setattr(line_dedup, "LONG_RUNS_FROM", 10)
    assert sorted(map(tuple, line_dedup.dedup_lines(docs, whole=True).collect())) == one
    assert [k["buckets"] for k in kinds if "buckets" in k] == ["array<int>"]


def test_line_dedup_writes_no_pairs_of_long_lines_that_differ(spark, monkeypatch):
    rng = random.Random(23)
    head = [f"w{rng.randrange(10**6)}" for _ in range(60)]
    docs = texts(spark, [" ".join([*head, *(f"w{rng.randrange(10**6)}" for _ in range(40))]) for _ in range(40)])
    pairs, stored = [], line_dedup.stored

    def counted(df):
        out = stored(df)
        if out.columns == ["src", "dst"]:
            pairs.append(out.count())
        return out

    monkeypatch.setattr(line_dedup, "stored", counted)
    assert line_dedup.dedup_lines(docs, whole=True).where("n_dropped > 0").count() == 0
    assert max(pairs) == 39  # those with the least line of the bucket


def test_line_dedup_writes_no_pairs_of_lines_just_under_the_similarity(spark, monkeypatch):
    rng = random.Random(24)
    head = [f"w{rng.randrange(10**6)}" for _ in range(50)]
    docs = texts(spark, [" ".join([*head, *(f"w{rng.randrange(10**6)}" for _ in range(14))]) for _ in range(40)])
    pairs, stored = [], line_dedup.stored

    def counted(df):
        out = stored(df)
        if out.columns == ["src", "dst"]:
            pairs.append(out.count())
        return out

    monkeypatch.setattr(line_dedup, "stored", counted)
    assert line_dedup.dedup_lines(docs, whole=True).where("n_dropped > 0").count() == 0
    assert max(pairs) <= 39  # those with the least line of the bucket


def test_line_dedup_runs_of_two_three_and_four_words_keep_the_links(spark, monkeypatch):
    rng = random.Random(25)
    lines = []
    for n in range(5, 62, 2):
        base = [f"w{rng.randrange(3000)}" for _ in range(n)]
        near = base.copy()
        for at in range(2, n // line_dedup.EVERY * line_dedup.EVERY, line_dedup.EVERY):
            near[at] = f"x{rng.randrange(3000)}"
        lines += [base, near, [*base, *(f"y{rng.randrange(3000)}" for _ in range(n // 4))]]
    docs = texts(spark, [" ".join(x) for x in lines])
    monkeypatch.setattr(line_dedup, "LONG_RUNS_FROM", 10)
    got = {r.doc_id: r.n_dropped for r in line_dedup.dedup_lines(docs, whole=True).collect()}
    assert got == {i: int(i % 3 > 0) for i in range(len(lines))}
    kinds = line_dedup.run_buckets(True)
    assert all(line_dedup.prefix(q) in kinds for q in (2, 3, 4))


def test_line_dedup_whole_short_lines(spark):
    rows = ["short line\n\n第一章第二节第三款", "Short line!\n\nshort lines", "第一章第二节第三款\n--"]
    got = {r.doc_id: (r.text, r.n_dropped) for r in line_dedup.dedup_lines(texts(spark, rows), whole=True).collect()}
    assert got == {0: (rows[0], 0), 1: ("\nshort lines", 1), 2: ("--", 1)}


def test_line_dedup_fuzzy_groups_against_brute_force(spark):
    rng = random.Random(8)
    words = [f"w{i}" for i in range(500)]
    lines = []
    for _ in range(12):
        base = [rng.choice(words) for _ in range(120)]
        lines.append(base)
        for _ in range(4):
            near = base.copy()
            near[rng.randrange(120)] = rng.choice(words)
            lines.append(near)
    rng.shuffle(lines)
    docs = texts(spark, [" ".join(x) for x in lines])
    seen = {r.doc: r for r in line_dedup.simhashes(docs, "doc_id", "text").collect()}
    parent = list(range(len(lines)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(lines)):
        for b in range(a):
            if ((seen[a].fp ^ seen[b].fp) & (2**64 - 1)).bit_count() <= 3:
                same = sum(x == y for x, y in zip(lines[a], lines[b], strict=True))
                if same >= 96 and find(a) != find(b):
                    parent[max(find(a), find(b))] = min(find(a), find(b))
    kept = {r.doc_id for r in line_dedup.dedup_lines(docs).where("n_dropped = 0").collect()}
    assert kept == {x for x in range(len(lines)) if find(x) == x} and len(kept) < len(lines)


def test_language_id_and_quality(spark):
    en, fr = "the cat sat on the mat with that thing", "le chat est sur la table avec une chose"
    rows = [(i, (en if i % 2 else fr) + f" {i}", "en" if i % 2 else "fr") for i in range(80)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    model = language_id.fit(docs)
    tests = texts(spark, [en, fr, None, "", "123 !!"])
    got = {r.doc_id: r for r in language_id.predict(tests, model).collect()}
    assert [got[i].lang_pred for i in range(5)] == ["en", "fr", "und", "und", "und"] and got[0].score > 0.5 and got[2].score == 0
    assert language_id.predict(tests, language_id.fit(empty(spark))).where("lang_pred <> 'und'").count() == 0
    labelled = spark.createDataFrame([(i, i % 2) for i in range(80)], "doc_id bigint, quality int")
    bad = docs.selectExpr("doc_id", "case when doc_id % 2 = 0 then upper(concat(text, '!! ')) else text end as text")
    net = quality.fit(bad, labelled)
    told = {r.doc_id: r.score for r in quality.predict(texts(spark, [en, fr.upper() + "!!", None, ""]), net).collect()}
    assert told[0] > told[1] and all(0 <= s <= 1 for s in told.values())
    assert quality.predict(tests, quality.fit(docs, labelled.where("false"))).where("score <> 0.5").count() == 0


def test_words_follow_the_contract():
    t = "A B\tc\x0bd\x1ce F"
    assert simhash.words_of(t) == [w.encode() for w in re.findall(r"[^\x20\x09-\x0D]+", t.replace("A", "a").replace("B", "b").replace("F", "f"))]
