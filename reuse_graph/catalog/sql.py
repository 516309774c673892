"""SQL twins of the method stages: plain joins over whole word lists, without fingerprints or the derived short cuts."""

from __future__ import annotations

WORDS = r"list_filter(regexp_split_to_array({}, '[ \t\r\n]+'), lambda w: w <> '')"
TOKS = f"toks AS (SELECT doc_id, source AS outlet, doc_id AS pub_rank, {WORDS.format('text')} AS words FROM documents)"


def windows(n: int) -> str:
    return f"win AS (SELECT doc_id, outlet, pos, array_to_string(words[pos+1:pos+{n}], ' ') AS gram, CASE WHEN pos > 0 THEN words[pos] END AS left_word FROM (SELECT *, unnest(range(0, len(words)-{n}+1)) AS pos FROM toks WHERE len(words) >= {n}))"


def seeds(n: int, outlets: int = 2, toks: str = TOKS) -> list[str]:
    return [
        toks,
        windows(n),
        f"sup AS (SELECT gram FROM win GROUP BY gram HAVING count(DISTINCT outlet) >= {outlets})",
        "hit AS (SELECT w.* FROM win w JOIN sup USING (gram))",
    ]


def markers(n: int, outlets: int = 2, toks: str = TOKS) -> list[str]:
    """Maximal matches of document pairs; of those that contain one another with equal document counts the longest."""
    return [
        *seeds(n, outlets, toks),
        "pairs AS (SELECT a.doc_id AS d1, b.doc_id AS d2, a.pos AS p1, a.pos - b.pos AS diag FROM hit a JOIN hit b ON a.gram = b.gram AND a.doc_id < b.doc_id)",
        "isles AS (SELECT *, p1 - row_number() OVER (PARTITION BY d1, d2, diag ORDER BY p1) AS isle FROM pairs)",
        f"spans AS (SELECT DISTINCT d1, s, n FROM (SELECT d1, min(p1) AS s, max(p1) - min(p1) + {n} AS n FROM isles GROUP BY d1, d2, diag, isle))",
        f"cand AS (SELECT DISTINCT array_to_string(words[s+1:s+n], ' ') AS marker, n, array_to_string(words[s+1:s+{n}], ' ') AS gram FROM spans JOIN toks ON d1 = doc_id)",
        "cov AS (SELECT DISTINCT c.marker, c.n, h.doc_id FROM cand c JOIN hit h USING (gram) JOIN toks t ON t.doc_id = h.doc_id WHERE array_to_string(t.words[h.pos+1:h.pos+c.n], ' ') = c.marker)",
        f"sized AS (SELECT marker, n, count(*) AS nd, count(DISTINCT outlet) AS no FROM cov JOIN toks USING (doc_id) GROUP BY marker, n HAVING count(DISTINCT outlet) >= {outlets})",
        "mk AS (SELECT md5(marker) AS marker_id, marker, n, nd, no FROM sized m WHERE NOT EXISTS (SELECT 1 FROM sized k WHERE k.nd = m.nd AND k.n > m.n AND contains(' ' || k.marker || ' ', ' ' || m.marker || ' ')))",
        "cover AS (SELECT marker_id, doc_id FROM cov JOIN mk USING (marker))",
        "ord AS (SELECT a.marker_id AS up, b.marker_id AS lo FROM mk a JOIN mk b ON a.n > b.n AND contains(' ' || a.marker || ' ', ' ' || b.marker || ' '))",
        "ordeq AS (SELECT up, lo FROM ord UNION ALL SELECT marker_id, marker_id FROM mk)",
        "rep AS (SELECT marker_id, doc_id, outlet, pub_rank FROM cover JOIN toks USING (doc_id))",
        "flags AS (SELECT r.*, NOT EXISTS (SELECT 1 FROM ord o JOIN rep q ON q.marker_id = o.up WHERE o.lo = r.marker_id AND q.doc_id = r.doc_id) AS is_maximal, pub_rank = min(pub_rank) OVER (PARTITION BY marker_id) AS is_source FROM rep r)",
        "kept AS (SELECT marker_id, doc_id, outlet, pub_rank FROM flags WHERE NOT is_source OR is_maximal)",
    ]


EXACT = """exact AS (SELECT marker_id, doc_id, outlet, pub_rank FROM flags f WHERE is_maximal OR EXISTS (
 SELECT 1 FROM ordeq t JOIN flags e ON e.marker_id = t.up AND e.is_maximal WHERE t.lo = f.marker_id AND e.pub_rank < f.pub_rank
 AND NOT EXISTS (SELECT 1 FROM ord b JOIN rep h ON h.marker_id = b.up AND h.doc_id = f.doc_id JOIN ordeq w ON w.lo = b.up AND w.up = t.up WHERE b.lo = f.marker_id)))"""
REACH = "reach AS (SELECT marker_id AS a, marker_id AS b FROM mk UNION SELECT r.a, e.b FROM reach r JOIN (SELECT up AS a, lo AS b FROM ord UNION ALL SELECT lo, up FROM ord) e ON r.b = e.a)"
MEMES = "memes AS (SELECT a AS marker_id, min(b) AS meme_id FROM reach GROUP BY a)"
EXPL = "expl AS (SELECT DISTINCT k.marker_id, k.doc_id, u.outlet AS src, k.outlet AS dst FROM kept k JOIN ordeq o ON o.lo = k.marker_id JOIN rep u ON u.marker_id = o.up WHERE u.pub_rank < k.pub_rank AND u.outlet <> k.outlet)"
EXPL_TIME = "expl AS (SELECT DISTINCT k.marker_id, k.doc_id, u.outlet AS src, k.outlet AS dst FROM {items} k JOIN memes m ON m.marker_id = k.marker_id JOIN memes n ON n.meme_id = m.meme_id JOIN rep u ON u.marker_id = n.marker_id WHERE u.pub_rank < k.pub_rank AND u.outlet <> k.outlet)"
FIRST = "firsts AS (SELECT marker_id, doc_id, outlet, pub_rank FROM kept JOIN memes USING (marker_id) QUALIFY row_number() OVER (PARTITION BY meme_id, outlet ORDER BY pub_rank, marker_id, doc_id) = 1)"
GREEDY = [
    "held AS (SELECT dst, src, list(marker_id || ':' || doc_id) AS items FROM expl GROUP BY dst, src)",
    """pick AS (SELECT dst, 0 AS step, '' AS src, 0::BIGINT AS gain, []::VARCHAR[] AS done FROM (SELECT DISTINCT dst FROM held)
 UNION ALL SELECT dst, step, src, gain, done FROM (SELECT p.dst, p.step + 1 AS step, h.src, len(list_filter(h.items, lambda x: NOT list_contains(p.done, x))) AS gain, list_concat(p.done, h.items) AS done,
 row_number() OVER (PARTITION BY p.dst ORDER BY len(list_filter(h.items, lambda x: NOT list_contains(p.done, x))) DESC, h.src) AS r FROM pick p JOIN held h ON h.dst = p.dst) WHERE r = 1 AND gain > 0)""",
    "net AS (SELECT src, dst, row_number() OVER (ORDER BY gain DESC, dst, step) AS rank, gain FROM pick WHERE step > 0)",
]


def draw(seed: int, purpose: str, *keys: str) -> str:
    """The engine's md5-seeded draw."""
    text = " || '|' || ".join([f"'{seed}|{purpose}'", *[f"({k})" for k in keys]])
    return f"(('0x' || substr(md5({text}), 1, 8))::BIGINT / 4294967296.0)"


def er_edges(n: int, seed: int = 1) -> str:
    return f"edges AS (SELECT a.i AS src, b.i AS dst FROM range({n}) a(i), range({n}) b(i) WHERE a.i <> b.i AND {draw(seed, 'edge', 'a.i', 'b.i')} < 1.0 / {n - 1})"


def scale_free_edges(n: int, p_in: float = 0.5, delta: float = 1.0, seed: int = 1) -> list[str]:
    """One edge for each node from 2 on; the end it wants is looked up along the edges it copies from."""
    return [
        f"grow AS (SELECT t, {draw(seed, 'kind', 't')} < {p_in} AS points, {draw(seed, 'old', 't')} < (t - 1) / (t - 1 + {delta} * t) AS copies, 1 + floor({draw(seed, 'edge', 't')} * (t - 1))::BIGINT AS edge, floor({draw(seed, 'node', 't')} * t)::BIGINT AS node FROM range(2, {n}) r(t))",
        """follow AS (SELECT t, points, copies, edge, node FROM grow UNION ALL
 SELECT f.t, f.points, g.copies, g.edge, g.node FROM follow f JOIN grow g ON g.t = f.edge WHERE f.copies AND g.points = f.points)""",
        """ends AS (SELECT f.t, f.points, CASE WHEN NOT f.copies THEN f.node WHEN f.edge = 1 THEN (CASE WHEN f.points THEN 1 ELSE 0 END) ELSE f.edge END AS other
 FROM follow f LEFT JOIN grow g ON g.t = f.edge WHERE NOT f.copies OR f.edge = 1 OR g.points <> f.points)""",
        "edges AS (SELECT 0::BIGINT AS src, 1::BIGINT AS dst UNION ALL SELECT CASE WHEN points THEN t ELSE other END, CASE WHEN points THEN other ELSE t END FROM ends)",
    ]


def infections(n: int, m: int, p: float = 0.5, steps: int = 10, seed: int = 1) -> list[str]:
    """The whole state, step by step."""
    return [
        f"""inf AS (SELECT 0 AS k, i AS infection, floor({draw(seed, 'start', 'i')} * {n})::BIGINT AS outlet, 0 AS step, NULL::BIGINT AS parent FROM range({m}) r(i) UNION ALL
 SELECT k + 1, infection, outlet, step, parent FROM (SELECT k, infection, outlet, step, parent FROM inf UNION ALL
 SELECT k, infection, dst, k + 1, arg_min(src, {{'u': u, 's': src}}) FROM (SELECT s.k, s.infection, e.src, e.dst, {draw(seed, 'infect', 's.infection', 's.k + 1', 'e.src', 'e.dst')} AS u FROM inf s JOIN edges e ON e.src = s.outlet
 WHERE NOT EXISTS (SELECT 1 FROM inf x WHERE x.infection = s.infection AND x.outlet = e.dst)) WHERE u < {p} GROUP BY k, infection, dst) WHERE k < {steps})""",
        f"spread AS (SELECT infection, outlet, step, parent FROM inf WHERE k = {steps})",
    ]


def documents(length: int = 100, alphabet: int = 10_000, least: float = 0.3, seed: int = 1) -> list[str]:
    """Every document from the one it was infected by."""
    word = f"list_transform(range({length}), lambda i: 'w' || floor({draw(seed, 'word', 'x.infection', 'x.outlet', 'i')} * {alphabet})::BIGINT)"
    n = f"floor({length} * ({least} + {1 - least} * {draw(seed, 'len', 'x.infection', 'x.outlet')}))::INT"
    start = lambda what: f"floor({draw(seed, what, 'infection', 'outlet')} * ({length} - n + 1))::INT"
    return [
        f"fresh AS (SELECT x.*, {word} AS own, {n} AS n FROM spread x)",
        f"""made AS (SELECT infection, outlet, step, own AS words FROM fresh WHERE step = 0 UNION ALL
 SELECT c.infection, c.outlet, c.step, list_concat(list_concat(c.own[1:c.b], p.words[c.a + 1:c.a + c.n]), c.own[c.b + c.n + 1:{length}]) AS words
 FROM made p JOIN (SELECT *, {start('from')} AS a, {start('to')} AS b FROM fresh WHERE step > 0) c ON c.infection = p.infection AND c.parent = p.outlet)""",
        "toks AS (SELECT row_number() OVER (ORDER BY step, infection, outlet) - 1 AS doc_id, 'n' || outlet AS outlet, row_number() OVER (ORDER BY step, infection, outlet) - 1 AS pub_rank, words, infection, step FROM made)",
    ]


def precision_recall(net: str = "net") -> list[str]:
    return [
        "truth AS (SELECT 'n' || src AS src, 'n' || dst AS dst FROM edges)",
        f"""curve AS (SELECT rank, hit, sum(hit) OVER (ORDER BY rank) / rank AS precision, sum(hit) OVER (ORDER BY rank) / (SELECT count(*) FROM truth) AS recall
 FROM (SELECT rank, CASE WHEN EXISTS (SELECT 1 FROM truth t WHERE t.src = n.src AND t.dst = n.dst) THEN 1 ELSE 0 END AS hit FROM {net} n))""",
    ]


def slices(n: int, where: str = "true") -> str:
    """Documents in n equal shares of their order, whose words carry the share's number."""
    return f"""toks AS (SELECT doc_id, outlet, pub_rank, slice, list_transform(words, lambda w: slice || ':' || w) AS words FROM (SELECT doc_id, source AS outlet, r AS pub_rank,
 floor(r * {n} / (SELECT count(*) FROM documents WHERE {where}))::INT AS slice, {WORDS.format('text')} AS words FROM (SELECT *, row_number() OVER (ORDER BY doc_id) - 1 AS r FROM documents WHERE {where})))"""


#: Explanations whose targets carry the slice of their marker, so that every slice has a network of its own.
BY_SLICE = "AS (SELECT e.marker_id, doc_id, src, split_part(marker, ':', 1) || '|' || dst AS dst FROM {} e JOIN mk USING (marker_id))"
NETS = "nets AS (SELECT split_part(dst, '|', 1)::INT AS slice, src, split_part(dst, '|', 2) AS dst FROM pick WHERE step > 0)"


def distances(n: int) -> str:
    return f"""dist AS (SELECT s.i::INT AS slice, (SELECT count(*) FROM nets a JOIN nets b ON b.slice = a.slice + 1 AND b.src = a.src AND b.dst = a.dst WHERE a.slice = s.i) AS n_both,
 (SELECT count(*) FROM (SELECT src, dst FROM nets WHERE slice = s.i UNION SELECT src, dst FROM nets WHERE slice = s.i + 1)) AS n_any FROM range({n - 1}) s(i))"""


def query(ctes: list[str], select: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(ctes) + "\n" + select
