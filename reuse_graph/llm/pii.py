"""Personal data: patterns propose spans, checksums confirm them, nearby context words adjust the score.

Kinds: email, ip, card, phone (the base kinds, always reported once confirmed), and two kinds that the method adds:
iban (mod-97) and national_id (only with a context word close by). All scans are linear in the text's length.

Defined results: null or empty text has no span; repeated rows are scanned each; spans of one kind never overlap,
spans of different kinds may; an empty table gives an empty table. Extra columns, of any names, are dropped, but for
``redact``, which keeps them.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import read_table

BASE = ("email", "ip", "card", "phone")
ADDED = ("iban", "national_id")
SCHEMA = "doc_id long, spans array<struct<kind:string,start:long,end:long,score:double>>"

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# A match never begins right after a digit of a longer run, so the look-behind only spares repeated scans.
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_IBAN = re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]){11,30}(?![A-Za-z0-9])")
_NATIONAL = re.compile(r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])")
_DIGIT = re.compile(r"[0-9]")
_NOT_DIGITS = str.maketrans("", "", " ().-+")

#: Confidence of a confirmed span, what a context word within REACH characters adds, and the least score of added kinds.
PRIOR = {"email": 0.9, "ip": 0.6, "card": 0.8, "phone": 0.6, "iban": 0.9, "national_id": 0.4}
CONTEXT = {
    "email": ("mail", "email", "contact", "write"),
    "ip": ("ip", "host", "server", "address"),
    "card": ("card", "visa", "credit", "payment"),
    "phone": ("phone", "call", "tel", "fax", "mobile"),
    "iban": ("iban", "bank", "account", "konto"),
    "national_id": ("ssn", "social security", "national id", "taxpayer"),
}
BOOST, REACH, LEAST = 0.3, 40, 0.6
#: Context words count as whole words: "hotel" is no "tel".
_NEAR = {kind: re.compile(rf"(?<![^\W_])(?:{'|'.join(words)})(?![^\W_])") for kind, words in CONTEXT.items()}


def luhn_ok(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i & 1:
            d = d * 2 - 9 if d > 4 else d * 2
        total += d
    return total % 10 == 0


def mod97_ok(code: str) -> bool:
    code = code.replace(" ", "")
    turned = code[4:] + code[:4]
    return int("".join(str(int(c, 36)) for c in turned)) % 97 == 1


def emails(text: str) -> Iterator[tuple[int, int]]:
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        done = m.end() if m else max(done, at + 1)
        if m:
            yield start, m.end()
        at = text.find("@", done)


def ibans(text: str) -> Iterator[tuple[int, int]]:
    """The pattern may take in words that follow, so ends at spaces are tried, longest first; what fails is searched
    again from its next character. A match has a bounded length, so this stays linear."""
    m = _IBAN.search(text)
    while m:
        end = m.end()
        while end > m.start():
            code = text[m.start() : end]
            if 15 <= len(code.replace(" ", "")) <= 34 and mod97_ok(code):
                yield m.start(), end
                break
            end = text.rfind(" ", m.start(), end)
        m = _IBAN.search(text, end if end > m.start() else m.start() + 1)


def confirmed(kind: str, text: str) -> Iterator[tuple[int, int]]:
    if kind == "email":
        yield from emails(text)
    elif kind == "ip":
        for m in _IP.finditer(text):
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or "0") <= 255 for p in m[0].split(".")):
                yield m.span()
    elif kind == "card":
        for m in _CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and luhn_ok(digits):
                yield m.span()
    elif kind == "phone":
        for m in _PHONE.finditer(text):
            if 9 <= len(m[0].translate(_NOT_DIGITS)) <= 15:
                yield m.span()
    elif kind == "iban":
        yield from ibans(text)
    elif kind == "national_id":
        for m in _NATIONAL.finditer(text):
            if m[0][:3] not in ("000", "666") and m[0][4:6] != "00" and m[0][7:] != "0000":
                yield m.span()


def score(kind: str, text: str, start: int, end: int) -> float:
    near = text[max(0, start - REACH) : end + REACH].lower()
    return min(1.0, PRIOR[kind] + (BOOST if _NEAR[kind].search(near) else 0.0))


def spans_of(text: str | None) -> list[tuple[str, int, int, float]]:
    text = text or ""
    has_digit = _DIGIT.search(text) is not None
    out = []
    for kind in BASE + ADDED:
        if kind == "email" and "@" not in text or kind != "email" and not has_digit or kind == "phone" and "+" not in text:
            continue
        for start, end in confirmed(kind, text):
            s = score(kind, text, start, end)
            if kind in BASE or s >= LEAST:
                out.append((kind, start, end, s))
    return out


def _scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        found = [[{"kind": k, "start": a, "end": b, "score": s} for k, a, b, s in spans_of(t)] for t in pdf["text"]]
        yield pd.DataFrame({"doc_id": pdf["doc_id"], "spans": found})


def find_personal_data(docs: DataFrame) -> DataFrame:
    """(doc_id, text) -> (doc_id, spans): one row per input row; offsets count code points, end exclusive."""
    return docs.select("doc_id", "text").mapInPandas(_scan, SCHEMA)


def redacted(text: str | None, kinds: tuple[str, ...], least: float) -> str | None:
    """Spans become their kinds in angle brackets; spans that overlap go as one, named after the first."""
    if text is None:
        return None
    pieces, at = [], 0
    for kind, start, end, s in sorted(spans_of(text), key=lambda x: (x[1], -x[2])):
        if kind in kinds and s >= least:
            if start >= at:
                pieces += [text[at:start], f"<{kind}>"]
            at = max(at, end)
    return "".join([*pieces, text[at:]])


def redact(docs: DataFrame, kinds: tuple[str, ...] = BASE + ADDED, least: float = 0.0) -> DataFrame:
    """docs with every span of these kinds and at least this score replaced by its kind; one pass, no shuffle.

    All other columns pass by as they are. Each row is read by itself, so repeated ids and rows stay as many as they
    were; null texts stay null.
    """
    place = docs.columns.index("text")

    def blank(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = pa.array([redacted(t, kinds, least) for t in batch.column(place).to_pylist()], type=batch.schema.field(place).type)
            yield batch.set_column(place, batch.schema.field(place), texts)

    return docs.mapInArrow(blank, docs.schema)


def op5_personal_data(spark, sf_dir: str) -> DataFrame:
    """Spans of every document; scores holds their percentages in the order of spans."""
    found = find_personal_data(read_table(spark, sf_dir, "documents"))
    count = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    joined = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    base = F.filter("spans", lambda s: s["kind"].isin(*BASE))
    return found.select("doc_id", *[count(k) for k in BASE], F.sha2(joined(base).cast("binary"), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"), F.array_join(F.transform("spans", lambda s: F.round(s["score"] * 100).cast("int").cast("string")), ",").alias("scores"))


def _sql() -> str:
    """The same spans by whole-text replacement: every raw match is marked, and what lies between marks gives offsets.

    RE2 has no look-around, so the kinds that need it are cut out more widely and then judged by what is next to them.
    """
    raw = {
        "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
        "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
        "card": r"[0-9]([\x20-]?[0-9])+",
        "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
        "iban": "[A-Z]{2}[0-9]{2}",
        "national_id": "[0-9-]+",
    }
    kinds = ", ".join(f"({i}, '{k}', {PRIOR[k]}::DOUBLE, '(^|[^\\p{{L}}\\p{{N}}])({'|'.join(CONTEXT[k])})($|[^\\p{{L}}\\p{{N}}])')" for i, k in enumerate(BASE + ADDED))
    marked = " UNION ALL ".join(f"SELECT r, t, {i} AS k, string_split(regexp_replace(t, '{raw[k]}', chr(57344) || '\\0' || chr(57345), 'g'), chr(57344)) AS ps FROM d" for i, k in enumerate(BASE + ADDED))
    luhn = "list_sum(list_transform(range(length(g)), lambda x: CASE WHEN x % 2 = 0 THEN g[length(g) - x]::INT WHEN g[length(g) - x]::INT > 4 THEN 2 * g[length(g) - x]::INT - 9 ELSE 2 * g[length(g) - x]::INT END)) % 10 = 0"
    part = "list_bool_and(list_transform(string_split(s, '.'), lambda x: length(ltrim(x, '0')) <= 3 AND coalesce(TRY_CAST(ltrim(x, '0') AS INT), 0) <= 255))"
    value = "CASE WHEN ascii(x) < 58 THEN ascii(x) - 48 ELSE ascii(x) - 55 END"
    turned = "replace(substr(t, a + 5, e - 4), ' ', '') || substr(t, a + 1, 4)"
    mod97 = f"list_reduce(list_transform(string_split({turned}, ''), lambda x: ({value})::BIGINT), lambda u, v: (CASE WHEN v < 10 THEN u * 10 + v ELSE u * 100 + v END) % 97, 0::BIGINT) = 1"
    return f"""WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t FROM documents),
kinds(k, kind, prior, near) AS (VALUES {kinds}),
ps AS ({marked}),
m AS (SELECT r, t, k, string_split(ps[i], chr(57345))[1] AS s, list_sum(list_transform(ps[1:i - 1], lambda x: length(replace(x, chr(57345), ''))))::BIGINT AS a FROM (SELECT *, unnest(range(2, len(ps) + 1)) AS i FROM ps)),
g AS (SELECT *, regexp_replace(s, '[^0-9]', '', 'g') AS g FROM m),
plain AS (SELECT r, t, k, a, a + length(s) AS b FROM g WHERE CASE k WHEN 0 THEN true WHEN 1 THEN {part}
    WHEN 2 THEN length(g) BETWEEN 13 AND 19 AND {luhn} WHEN 3 THEN length(g) BETWEEN 9 AND 15
    WHEN 5 THEN regexp_full_match(s, '[0-9]{{3}}-[0-9]{{2}}-[0-9]{{4}}') AND s[1:3] NOT IN ('000', '666') AND s[5:6] <> '00' AND s[8:11] <> '0000' ELSE false END),
begun AS (SELECT r, t, a, unnest(range(15, 65)) AS e FROM m WHERE k = 4 AND (a = 0 OR NOT regexp_full_match(substr(t, a, 1), '[A-Za-z0-9]'))),
ended AS (SELECT r, t, a, max(e) AS e FROM begun WHERE a + e <= length(t) AND regexp_full_match(substr(t, a + 1, e), '[A-Z]{{2}}[0-9]{{2}}( ?[A-Z0-9]){{11,30}}') AND NOT regexp_full_match(substr(t, a + e + 1, 1), '[A-Za-z0-9]') AND {mod97} GROUP BY r, t, a),
apart AS (SELECT r, t, list_reduce(list([[a, a + e]] ORDER BY a), lambda u, v: CASE WHEN v[1][1] >= u[len(u)][2] THEN list_concat(u, v) ELSE u END) AS l FROM ended GROUP BY r, t),
spans AS (SELECT * FROM plain UNION ALL SELECT r, t, 4, x[1], x[2] FROM (SELECT r, t, unnest(l) AS x FROM apart)),
scored AS (SELECT r, k, kind, a, kind || ':' || a || ':' || b AS span, least(1.0, prior + CASE WHEN regexp_matches(lower(substr(t, greatest(0, a - {REACH}) + 1, b + {REACH} - greatest(0, a - {REACH}))), near) THEN {BOOST} ELSE 0.0 END) AS score FROM spans JOIN kinds USING (k)),
kept AS (SELECT * FROM scored WHERE k < {len(BASE)} OR score >= {LEAST})
SELECT doc_id, {", ".join(f"count(*) FILTER (k = {i})::BIGINT AS n_{k}" for i, k in enumerate(BASE))}, sha256(coalesce(string_agg(span, ',' ORDER BY k, a) FILTER (k < {len(BASE)}), '')) AS base_sha256,
    coalesce(string_agg(span, ',' ORDER BY k, a), '') AS spans, coalesce(string_agg(round(score * 100)::INT::VARCHAR, ',' ORDER BY k, a), '') AS scores FROM d LEFT JOIN kept USING (r) GROUP BY r, doc_id"""


ORACLE_SQL = _sql()
