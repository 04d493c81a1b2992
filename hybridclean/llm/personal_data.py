"""Personal data: patterns propose spans, checksums confirm them, nearby words move the score.

Main path: DataFrame functions only. Matches come from `regexp_extract_all`, the text between them from
`split` with the same pattern; running lengths of both give code-point positions (in two levels, so a text
with very many matches stays near linear). The patterns use possessive repeats and look-behinds that accept the
same matches as the plain forms in `PLAIN` but never backtrack over a run twice.

Defined results: a null or empty text has no spans; every row keeps its own result, repeated rows too; the
frame's other columns are kept and `pii` replaces a column of that name; an empty table gives an empty one.
Spans of base kinds (email, ip, card, phone) are always kept; those of added kinds (iban, secret) need a
score of `accept` or more. Spans of different kinds may overlap.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import table

#: The plain patterns by kind, in the order in which kinds are listed.
PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    "iban": r"[A-Z]{2}[0-9]{2}(?:[A-Z0-9]{11,30}|(?: [A-Z0-9]{4}){2,7}(?: [0-9]{1,3})?)",
    "secret": r"[0-9a-f]{32,}",
}
#: The same matches without backtracking: a match starts where its run starts or where the last one ended.
FAST = PLAIN | {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "secret": r"[0-9a-f]{32,}+",
}
BASE = ("email", "ip", "card", "phone")
OCTET = "0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})"
#: Score without context, what a nearby word adds, the words.
SCORES = {
    "email": (0.9, 0.1, "mail|contact|write"),
    "ip": (0.6, 0.3, "ip|host|server|address"),
    "card": (0.8, 0.2, "card|visa|credit|pay|konto|carte|tarjeta"),
    "phone": (0.6, 0.3, "tel|phone|call|mobile|fax"),
    "iban": (0.9, 0.1, "iban|bank|account|konto|compte|cuenta"),
    "secret": (0.4, 0.5, "token|secret|key|passw|api"),
}
CHUNK, NEAR, ACCEPT = 64, 40, 0.6
SPAN = "struct<kind:string,start:int,end:int,score:double>"


def luhn(digits: str) -> str:
    """SQL: the digits string passes Luhn's check."""
    return (
        f"aggregate(transform(split(reverse({digits}), ''), (c, i) -> case when i % 2 = 0 then cast(c as int) "
        "when cast(c as int) < 5 then 2 * cast(c as int) else 2 * cast(c as int) - 9 end), 0, (a, x) -> a + x) % 10 = 0"
    )


def mod97(code: str) -> str:
    """SQL: the code, four characters moved to the end and letters read as 10 to 35, leaves 1 modulo 97."""
    return (
        f"aggregate(split(concat(substr({code}, 5), substr({code}, 1, 4)), ''), 0, (a, c) -> "
        "case when ascii(c) < 65 then (a * 10 + ascii(c) - 48) % 97 else (a * 100 + ascii(c) - 55) % 97 end) = 1"
    )


#: SQL conditions on a match m.
VALID = {
    "email": "true",
    "ip": rf"rlike(m, r'^{OCTET}(?:\.{OCTET}){{3}}$')",
    "card": f"length(translate(m, '- ', '')) between 16 and 19 and {luhn("translate(m, '- ', '')")}",
    "phone": "length(regexp_replace(m, '[^0-9]', '')) between 8 and 15",
    "iban": mod97("replace(m, ' ', '')"),
    "secret": "true",
}


def placed(matches: str, gaps: str) -> Column:
    """array<struct<s, m>>: each match with the code points before it."""
    last = f"(size({matches}) - 1) div {CHUNK}"
    zipped = f"zip_with({matches}, slice({gaps}, 1, size({matches})), (m, p) -> named_struct('m', m, 'gap', length(p)))"
    chunks = f"transform(sequence(0, {last}), j -> slice({zipped}, j * {CHUNK} + 1, {CHUNK}))"
    total = "aggregate(c, 0, (a, x) -> a + x.gap + length(x.m))"
    bases = f"aggregate(ch, named_struct('p', 0, 'o', array(0)), (b, c) -> named_struct('p', b.p + {total}, 'o', concat(b.o, array(b.p + {total}))), b -> slice(b.o, 1, size(ch)))"
    inner = (
        "aggregate(c, named_struct('p', b, 'o', cast(array() as array<struct<s:int,m:string>>)), (a, x) -> named_struct('p', a.p + x.gap + length(x.m), "
        "'o', concat(a.o, array(named_struct('s', a.p + x.gap, 'm', x.m)))), a -> a.o)"
    )
    found = f"flatten(transform(array({chunks}), ch -> flatten(zip_with(ch, {bases}, (c, b) -> {inner}))))"
    return F.expr(f"case when size({matches}) > 0 then {found} else cast(array() as array<struct<s:int,m:string>>) end")


def find_personal(docs: DataFrame, text: str = "text", kinds=tuple(PLAIN), accept: float = ACCEPT) -> DataFrame:
    """The frame with `pii`: array of (kind, start, end, score), by kind in the order given, then by start."""
    now = docs.drop("pii").withColumn("__t", F.coalesce(F.col(text), F.lit("")))
    out = [c for c in now.columns if c != "__t"]
    now = now.withColumns({f"__m_{k}": F.regexp_extract_all("__t", F.lit(FAST[k]), F.lit(0)) for k in kinds})
    none = F.array().cast("array<string>")
    now = now.withColumns({f"__g_{k}": F.when(F.size(f"__m_{k}") > 0, F.split("__t", FAST[k])).otherwise(none) for k in kinds})
    now = now.withColumns({f"__p_{k}": placed(f"__m_{k}", f"__g_{k}") for k in kinds})
    spans = []
    for k in kinds:
        low, more, words = SCORES[k]
        near = f"lower(concat(substr(__t, greatest(x.s - {NEAR}, 0) + 1, least(x.s, {NEAR})), ' ', substr(__t, x.s + length(x.m) + 1, {NEAR})))"
        score = f"{low}D + case when rlike({near}, '{words}') then {more}D else 0D end"
        valid = VALID[k].replace("(m,", "(x.m,")
        keep = "true" if k in BASE else f"x.score >= {accept}D"
        spans.append(
            f"filter(transform(filter(__p_{k}, x -> {valid}), x -> named_struct('kind', '{k}', 'start', x.s, 'end', x.s + length(x.m), 'score', {score})), x -> {keep})"
        )
    return now.withColumn("pii", F.expr(f"cast(concat({', '.join(spans)}) as array<{SPAN}>)")).select(*out, "pii")


def redact(docs: DataFrame, text: str = "text", kinds=tuple(PLAIN)) -> DataFrame:
    """The frame with every span found replaced by its kind in angle brackets; overlapping spans are merged
    under the kind of the first. Columns are as before."""
    cols = docs.columns
    now = find_personal(docs, text, kinds)
    merged = (
        "aggregate(array_sort(transform(pii, x -> named_struct('s', x.start, 'e', x.end, 'k', x.kind))), cast(array() as array<struct<s:int,e:int,k:string>>), (a, x) -> "
        "case when size(a) > 0 and x.s < element_at(a, -1).e then concat(slice(a, 1, size(a) - 1), array(named_struct('s', element_at(a, -1).s, 'e', greatest(x.e, element_at(a, -1).e), 'k', element_at(a, -1).k))) "
        "else concat(a, array(x)) end)"
    )
    now = now.withColumn("__s", F.expr(merged))
    before = "case when i = 0 then 0 else __s[i - 1].e end"
    masked = f"concat(concat_ws('', transform(__s, (x, i) -> concat(substr({text}, {before} + 1, x.s - ({before})), '<', x.k, '>'))), substr({text}, element_at(__s, -1).e + 1))"
    return now.withColumn(text, F.when(F.size("pii") > 0, F.expr(masked)).otherwise(F.col(text))).select(*cols)


def op8_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = find_personal(docs).select("doc_id", "pii")
    told = "concat_ws(',', transform({}, x -> concat(x.kind, ':', x.start, ':', x.end)))"
    n = {f"n_{k}": F.expr(f"cast(size(filter(pii, x -> x.kind = '{k}')) as bigint)") for k in BASE}
    base = told.format("filter(pii, x -> x.kind in ('email', 'ip', 'card', 'phone'))")
    return found.select("doc_id", *[c.alias(k) for k, c in n.items()], F.sha2(F.expr(base), 256).alias("base_sha256"), F.expr(told.format("pii")).alias("spans"))


def _sql() -> str:
    """The plain patterns in DuckDB, positions from the lengths of pieces and matches."""
    ok = {
        "email": "true",
        "ip": r"len(list_filter(string_split(m, '.'), lambda p: length(ltrim(p, '0')) > 3 or cast(coalesce(nullif(ltrim(p, '0'), ''), '0') as bigint) > 255)) = 0",
        "card": "length(regexp_replace(m, '[^0-9]', '', 'g')) between 16 and 19 and list_sum([case when i % 2 = 1 then cast(substr(reverse(regexp_replace(m, '[^0-9]', '', 'g')), i, 1) as int) "
        "else (2 * cast(substr(reverse(regexp_replace(m, '[^0-9]', '', 'g')), i, 1) as int)) // 10 + (2 * cast(substr(reverse(regexp_replace(m, '[^0-9]', '', 'g')), i, 1) as int)) % 10 end "
        "for i in range(1, length(regexp_replace(m, '[^0-9]', '', 'g')) + 1)]) % 10 = 0",
        "phone": "length(regexp_replace(m, '[^0-9]', '', 'g')) between 8 and 15",
        "iban": "cast(array_to_string([case when ascii(c) < 65 then c else cast(ascii(c) - 55 as varchar) end for c in string_split(substr(replace(m, ' ', ''), 5) || substr(replace(m, ' ', ''), 1, 4), '')], '') as hugeint) % 97 = 1",
        "secret": f"regexp_matches(lower(substr(t, greatest(s - {NEAR}, 0) + 1, least(s, {NEAR})) || ' ' || substr(t, s + length(m) + 1, {NEAR})), '{SCORES['secret'][2]}')",
    }
    ok["iban"] = "iban_rest(replace(m, ' ', '')) = 1"
    parts = []
    for i, k in enumerate(PLAIN):
        parts.append(
            f"select doc_id, {i} as k, '{k}' as kind, s, s + length(m) as e from (select doc_id, t, unnest(ms) as m, unnest([cast(list_sum([length(x) for x in ps[1:i]]) + coalesce(list_sum([length(x) for x in ms[1:i-1]]), 0) as bigint) for i in range(1, len(ms) + 1)]) as s "
            f"from (select doc_id, t, regexp_extract_all(t, '{PLAIN[k]}') as ms, string_split_regex(t, '{PLAIN[k]}') as ps from d) where len(ms) > 0) where {ok[k]}"
        )
    rest = "list_reduce(list_prepend(0, [case when ascii(c) < 65 then ascii(c) - 48 else ascii(c) - 55 end for c in string_split(substr(replace(m, ' ', ''), 5) || substr(replace(m, ' ', ''), 1, 4), '')]), lambda a, x: (a * (case when x > 9 then 100 else 10 end) + x) % 97) = 1"
    body = " union all ".join(parts).replace("iban_rest(replace(m, ' ', '')) = 1", rest)
    return f"""with d as (select doc_id, coalesce(text, '') as t from documents), f as ({body}),
g as (select doc_id, count(*) filter (kind = 'email') as n_email, count(*) filter (kind = 'ip') as n_ip, count(*) filter (kind = 'card') as n_card, count(*) filter (kind = 'phone') as n_phone,
 string_agg(kind || ':' || s || ':' || e, ',' order by k, s) filter (k < 4) as base, string_agg(kind || ':' || s || ':' || e, ',' order by k, s) as spans from f group by doc_id)
select d.doc_id, coalesce(n_email, 0) as n_email, coalesce(n_ip, 0) as n_ip, coalesce(n_card, 0) as n_card, coalesce(n_phone, 0) as n_phone, sha256(coalesce(base, '')) as base_sha256, coalesce(spans, '') as spans
from d left join g using (doc_id)"""


OP8_SQL = _sql()
