"""DuckDB SQL that answers the same questions from sets of bit positions: no words, bounds or slices."""

from __future__ import annotations

from ..config import Threshold

_CODE = "(CASE WHEN {0} = ' ' THEN 0 ELSE ascii({0}) - 96 END)"


def _pairs(table: str, id_expr: str, text_expr: str) -> str:
    clean = f"regexp_replace(lower(coalesce({text_expr}, '')), '[^a-z]+', ' ', 'g')"
    return f"""ids AS (SELECT DISTINCT {id_expr} AS fp_id FROM {table}),
lt AS (SELECT {id_expr} AS fp_id, string_split({clean}, '') AS c FROM {table}),
f AS (SELECT DISTINCT fp_id, (27 * {_CODE.format('c[i]')} + {_CODE.format('c[i + 1]')})::INTEGER AS pos FROM (SELECT fp_id, c, unnest(range(1, len(c))) AS i FROM lt))"""


def _words(m: int) -> str:
    return f"""ids AS (SELECT DISTINCT doc_id AS fp_id FROM documents),
f AS (SELECT DISTINCT fp_id, (('0x' || substr(md5(w), 1, 8))::BIGINT % {m})::INTEGER AS pos
      FROM (SELECT doc_id AS fp_id, unnest(regexp_extract_all(lower(coalesce(text, '')), '[a-z]+')) AS w FROM documents))"""


_KEYED = "ids AS (SELECT DISTINCT fp_id FROM f0), f AS (SELECT DISTINCT fp_id, pos FROM f0)"

POSITIONS = {
    "letter_pairs": _pairs("documents", "doc_id", "text"),
    "hashed_words_881": _words(881),
    "hashed_words_1024": _words(1024),
    "hashed_words_2048": _words(2048),
    "sign_bits": """ids AS (SELECT DISTINCT vec_id AS fp_id FROM embeddings),
f AS (SELECT vec_id AS fp_id, (i - 1)::INTEGER AS pos FROM (SELECT vec_id, embedding, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings) WHERE embedding[i] > 0)""",
    "basket": f"""ty AS (SELECT p_type, row_number() OVER (ORDER BY p_type) - 1 AS r FROM (SELECT DISTINCT p_type FROM part)),
f0 AS (SELECT o_custkey AS fp_id, (6 * (regexp_extract(p_brand, '(\\d+)$', 1)::INTEGER - 1) + r)::INTEGER AS pos FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey JOIN ty USING (p_type)), {_KEYED}""",
    "part_suppliers": f"f0 AS (SELECT l_partkey AS fp_id, l_suppkey::INTEGER AS pos FROM lineitem), {_KEYED}",
    "hour_of_week": f"f0 AS (SELECT user_id AS fp_id, (24 * (isodow(ts) - 1) + hour(ts))::INTEGER AS pos FROM events), {_KEYED}",
    "event_hours": f"""ty AS (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS r FROM (SELECT DISTINCT event_type FROM events)),
f0 AS (SELECT user_id AS fp_id, (24 * r + hour(ts))::INTEGER AS pos FROM events JOIN ty USING (event_type)), {_KEYED}""",
    "event_props": f"f0 AS (SELECT * FROM (SELECT user_id AS fp_id, json_extract_string(props, '$.k')::INTEGER AS pos FROM events) WHERE pos BETWEEN 0 AND 99), {_KEYED}",
    "page_pairs": _pairs("pages", "page_id", "regexp_replace(html, '<[^>]*>', ' ', 'g')"),
    "turn_pairs": _pairs("conversations", "conv_id * 1000000 + turn", "text"),
    "bench_pairs": _pairs("benchmark", "item_id", "text"),
}


def base(encoder: str, m: int = 729) -> str:
    """CTEs: f(fp_id, pos), o(fp_id, ones), q(qid, q_ones) and p(qid, fp_id, inter, uni, q_ones, ones)."""
    return f"""WITH {POSITIONS[encoder]},
o AS (SELECT ids.fp_id, count(f.pos)::BIGINT AS ones FROM ids LEFT JOIN f USING (fp_id) GROUP BY 1),
q AS (SELECT fp_id AS qid, ones AS q_ones FROM o QUALIFY row_number() OVER (ORDER BY md5('1-' || fp_id::VARCHAR)) <= least(1000, greatest(20, (SELECT count(*) FROM o) // 10))),
x AS (SELECT a.fp_id AS qid, b.fp_id, count(*) AS inter FROM q JOIN f a ON a.fp_id = q.qid JOIN f b ON a.pos = b.pos GROUP BY 1, 2),
p AS (SELECT q.qid, o.fp_id, coalesce(inter, 0)::BIGINT AS inter, (q_ones + ones - coalesce(inter, 0))::BIGINT AS uni, q_ones, ones
      FROM q CROSS JOIN o LEFT JOIN x ON x.qid = q.qid AND x.fp_id = o.fp_id)"""


SCORE = "round(CASE WHEN uni = 0 THEN 1.0 ELSE inter / uni END, 6)::DOUBLE"


def answers(encoder: str, t: str) -> str:
    th = Threshold.parse(t)
    return f"{base(encoder)}\nSELECT qid, fp_id, inter, uni, {SCORE} AS score FROM p WHERE inter * {th.den} >= uni * {th.num}"


def bounded(t: Threshold) -> str:
    return f"ones >= (q_ones * {t.num} + {t.den - 1}) // {t.den} AND ones <= q_ones * {t.den} // {t.num}"


def sliced(encoder: str, m: int, k: int, t: str, rearrange: bool = True) -> str:
    """CTEs up to a(qid, fp_id, s, alive): whether a pair of the bounds is read in slice s."""
    th = Threshold.parse(t)
    order = "freq DESC, pos" if rearrange else "pos"
    width = -(-m // k)
    return f"""{base(encoder)},
ord AS (SELECT pos, (row_number() OVER (ORDER BY {order}) - 1) // {width} AS s FROM (SELECT g.pos, count(f.pos) AS freq FROM (SELECT unnest(range({m}))::INTEGER AS pos) g LEFT JOIN f USING (pos) GROUP BY 1)),
fs AS (SELECT fp_id, pos, s FROM f JOIN ord USING (pos)),
cs AS (SELECT fp_id, s, count(*) AS n FROM fs GROUP BY 1, 2),
xs AS (SELECT a.fp_id AS qid, b.fp_id, a.s, count(*) AS inter FROM q JOIN fs a ON a.fp_id = q.qid JOIN fs b ON a.pos = b.pos GROUP BY 1, 2, 3),
g AS (SELECT p.qid, p.fp_id, r.s, coalesce(a.n, 0) AS qc, coalesce(b.n, 0) AS fc, coalesce(xs.inter, 0) AS i
      FROM (SELECT * FROM p WHERE {bounded(th)}) p CROSS JOIN (SELECT unnest(range({k})) AS s) r
      LEFT JOIN cs a ON a.fp_id = p.qid AND a.s = r.s LEFT JOIN cs b ON b.fp_id = p.fp_id AND b.s = r.s LEFT JOIN xs ON xs.qid = p.qid AND xs.fp_id = p.fp_id AND xs.s = r.s),
v AS (SELECT qid, fp_id, s, sum(i) OVER w + sum(least(qc, fc)) OVER e - sum(least(qc, fc)) OVER w AS num, sum(qc + fc - i) OVER w + sum(greatest(qc, fc)) OVER e - sum(greatest(qc, fc)) OVER w AS den
      FROM g WINDOW w AS (PARTITION BY qid, fp_id ORDER BY s ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), e AS (PARTITION BY qid, fp_id)),
a AS (SELECT qid, fp_id, s, coalesce(min(CASE WHEN num * {th.den} >= den * {th.num} THEN 1 ELSE 0 END) OVER (PARTITION BY qid, fp_id ORDER BY s ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 1) AS alive FROM v)"""


def fragments(encoder: str, m: int, k: int, t: str, rearrange: bool = True) -> str:
    return f"{sliced(encoder, m, k, t, rearrange)}\nSELECT qid, (s + 1)::BIGINT AS slice, sum(alive)::BIGINT AS n FROM a GROUP BY ALL"
