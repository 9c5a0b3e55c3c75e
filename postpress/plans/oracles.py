"""SQL of the same results for DuckDB: collections, gaps, filters and parsers as common table expressions."""

from __future__ import annotations

from ..codecs.classic import MIXED28, UNIFORM28, UNIFORM60
from ..functions.columns import S16, S26

TOKEN = r"'[^\x00-\x2f\x3a-\x60\x7b-\x7f]+'"


def _text(source: str) -> str:
    return f"SELECT docid, unnest(regexp_extract_all(lower(t), {TOKEN})) AS term FROM ({source})"


#: docid, term of every occurrence, by collection.
OCCURRENCES = {
    "documents": _text("SELECT row_number() OVER (ORDER BY source NULLS FIRST, doc_id NULLS FIRST) AS docid, text AS t FROM documents"),
    "documents_natural": _text("SELECT doc_id + 1 AS docid, text AS t FROM documents"),
    "documents_hashed": _text("SELECT row_number() OVER (ORDER BY md5(doc_id::VARCHAR)) AS docid, text AS t FROM documents"),
    "pages": _text("SELECT row_number() OVER (ORDER BY url NULLS FIRST, page_id NULLS FIRST) AS docid, regexp_replace(html, '<[^>]*>', ' ', 'g') AS t FROM pages"),
    "turns": _text("SELECT row_number() OVER (ORDER BY conv_id NULLS FIRST, turn NULLS FIRST) AS docid, text AS t FROM conversations"),
    "benchmark": _text("SELECT row_number() OVER (ORDER BY item_id) AS docid, text AS t FROM benchmark"),
    "lineitem": "SELECT l_orderkey + 1 AS docid, l_suppkey::VARCHAR AS term FROM lineitem",
    "orders": "SELECT o_orderkey + 1 AS docid, o_orderpriority AS term FROM orders",
    "events": "SELECT row_number() OVER (ORDER BY ts, event_id) AS docid, event_type AS term FROM events",
    "users": "SELECT row_number() OVER (ORDER BY ts, event_id) AS docid, user_id::VARCHAR AS term FROM events",
    "customers": "SELECT o_orderkey + 1 AS docid, o_custkey::VARCHAR AS term FROM orders",
    "lineitem_parts": "SELECT l_orderkey + 1 AS docid, l_partkey::VARCHAR AS term FROM lineitem",
}


def postings(name: str) -> str:
    """CTEs up to p(term, docid, freq)."""
    if name == "parts":
        return "p AS (SELECT p_brand AS term, p_partkey + 1 AS docid, sum(p_size)::BIGINT AS freq FROM part GROUP BY ALL)"
    if name == "lineitem_quantity":
        return "p AS (SELECT l_suppkey::VARCHAR AS term, l_orderkey + 1 AS docid, sum(l_quantity::BIGINT)::BIGINT AS freq FROM lineitem GROUP BY ALL)"
    if name == "vectors":
        return (
            "e AS (SELECT vec_id + 1 AS docid, unnest(range(0, len(embedding))) AS pos, embedding FROM embeddings), "
            "z AS (SELECT docid, pos, CASE WHEN embedding[pos + 1] >= 0 THEN floor(embedding[pos + 1]::DOUBLE * 100 + 0.5) ELSE ceil(embedding[pos + 1]::DOUBLE * 100 - 0.5) END::BIGINT AS s FROM e), "
            "p AS (SELECT pos::VARCHAR AS term, docid, CASE WHEN s >= 0 THEN 2 * s ELSE -2 * s - 1 END + 1 AS freq FROM z)"
        )
    return f"tok AS ({OCCURRENCES[name]}), p AS (SELECT term, docid::BIGINT AS docid, count(*)::BIGINT AS freq FROM tok GROUP BY ALL)"


def ranked(name: str, min_df: int = 128, multiple: int = 128) -> str:
    """CTEs up to k(term, docid, freq, pos, gap, kept): kept as the filter says; gaps over the whole list."""
    return f"""{postings(name)},
r AS (SELECT *, row_number() OVER (PARTITION BY term ORDER BY docid) AS pos, count(*) OVER (PARTITION BY term) AS df,
  docid - lag(docid, 1, 0) OVER (PARTITION BY term ORDER BY docid) AS gap FROM p),
k AS (SELECT term, docid, freq, pos, gap, df, df >= {min_df} AND pos <= df - df % {multiple} AS kept FROM r)"""


def streams(name: str, min_df: int = 128, multiple: int = 128, where: str = "kept") -> str:
    """CTEs up to v(stream, term, pos, value, mag)."""
    return f"""{ranked(name, min_df, multiple)},
v AS (SELECT *, CASE WHEN value <= 1 THEN 0 ELSE length(bin(value - 1)) END AS mag FROM (
  SELECT 'gap' AS stream, term, pos, gap AS value FROM k WHERE {where} UNION ALL SELECT 'freq', term, pos, freq FROM k WHERE {where}))"""


def select_sql(column: str, s=S16) -> str:
    return "CASE " + " ".join(f"WHEN {column} <= {x} THEN {k}" for k, x in enumerate(s)) + " END"


def width_sql(column: str, s=S16) -> str:
    return f"([{', '.join(map(str, s))}])[{column} + 1]"


def blocks(name: str, s, size: int) -> str:
    """CTEs up to b(stream, term, blk, n, sel, width)."""
    return f"""{streams(name)},
b0 AS (SELECT stream, term, (pos - 1) // {size} AS blk, count(*) AS n, max(mag) AS top FROM v GROUP BY ALL),
b AS (SELECT *, {select_sql('top', s)} AS sel, {width_sql(select_sql('top', s), s)} AS width FROM b0)"""


def blockpack_bits(name: str, s, size: int, sel_bits: int) -> str:
    """Bits of byte-aligned lists: selectors in front, then payloads."""
    return f"""SELECT stream, sum(postings)::BIGINT AS postings, (8 * sum(ceil(sel / 8.0) + ceil(pay / 8.0)))::BIGINT AS bits
FROM (SELECT stream, term, sum(n) AS postings, {sel_bits} * count(*) AS sel, sum(n * width) AS pay FROM b GROUP BY ALL) GROUP BY stream"""


def _layout(lay) -> str:
    """A layout as offsets, counts and widths of its runs."""
    at, runs = 0, []
    for c, w in lay:
        runs.append(f"{{'o': {at}, 'c': {c}, 'w': {w}}}")
        at += c
    return f"{{'c': {at}, 'runs': [{', '.join(runs)}]}}"


def word_counts(name: str, layout: str) -> str:
    """Greedy parse of every list by recursion: words of each stream."""
    layouts = {"9": UNIFORM28, "16": MIXED28, "28r": UNIFORM28, "64": UNIFORM60}[layout]
    run = {
        "9": "0",
        "16": "0",
        "28r": f"least(ones[pos], {(1 << 28) - 1})",
        "64": "CASE WHEN ones[pos] >= 240 THEN 240 WHEN ones[pos] >= 120 THEN 120 ELSE 0 END",
    }[layout]
    size = 64 if layout == "64" else 32
    return f"""WITH RECURSIVE {streams(name)},
o AS (SELECT *, coalesce(min(CASE WHEN value > 1 THEN pos END) OVER (PARTITION BY stream, term ORDER BY pos ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING),
  max(pos) OVER (PARTITION BY stream, term) + 1) - pos AS ones FROM v),
l AS (SELECT stream, term, list(mag ORDER BY pos) AS mags, list(ones ORDER BY pos) AS ones, count(*) AS n FROM o GROUP BY ALL),
lay AS (SELECT [{', '.join(_layout(x) for x in layouts)}] AS lays),
w AS (
  SELECT stream, term, 1::BIGINT AS pos, 0::BIGINT AS words FROM l
  UNION ALL
  SELECT stream, term, (pos + greatest(list_max(list_transform(lays, lambda y: CASE WHEN list_bool_and(list_transform(y.runs,
      lambda x: pos + x.o > n OR list_max(mags[pos + x.o : least(pos + x.o + x.c - 1, n)]) <= x.w)) THEN least(y.c, n - pos + 1) ELSE 0 END)), {run}))::BIGINT, words + 1
  FROM w JOIN l USING (stream, term), lay WHERE pos <= n)
SELECT stream, sum(words)::BIGINT AS words, ({size} * sum(words))::BIGINT AS bits FROM (SELECT stream, term, max(words) AS words FROM w GROUP BY ALL) GROUP BY stream"""


def interpolative_bits(ctes: str, lists: str) -> str:
    """Code bits of middle-first coding by recursion over ranges. lists: (stream, term, sums list, n); the last sum is stored apart."""
    return f"""WITH RECURSIVE {ctes},
l AS ({lists}),
t AS (
  SELECT stream, term, 1::BIGINT AS i, n - 1 AS j, 0::BIGINT AS lo, sums[n] AS hi FROM l
  UNION ALL
  SELECT stream, term, CASE WHEN side = 0 THEN i ELSE m + 1 END, CASE WHEN side = 0 THEN m - 1 ELSE j END, CASE WHEN side = 0 THEN lo ELSE sums[m] END, CASE WHEN side = 0 THEN sums[m] ELSE hi END
  FROM (SELECT t.*, l.sums, (i - 1 + j - 1) // 2 + 1 AS m FROM t JOIN l USING (stream, term) WHERE i <= j), (VALUES (0), (1)) AS s(side)),
c AS (SELECT stream, term, (hi - lo) - (j - i + 1) AS r, sums[(i - 1 + j - 1) // 2 + 1] - lo - 1 - ((i - 1 + j - 1) // 2 + 1 - i) AS y FROM t JOIN l USING (stream, term) WHERE i <= j),
w AS (SELECT *, CASE WHEN r <= 1 THEN 0 ELSE length(bin(r - 1)) END AS w FROM c),
z AS (SELECT *, (1::BIGINT << w) - r AS short FROM w),
bits AS (SELECT stream, term, sum(CASE WHEN w = 0 THEN 0 WHEN y >= (r - short) // 2 AND y < (r - short) // 2 + short THEN w - 1 ELSE w END) AS code FROM z GROUP BY ALL)
SELECT stream, sum(n)::BIGINT AS postings, sum(coalesce(code, 0))::BIGINT AS code_bits,
  sum(8 * (ceil(coalesce(code, 0) / 8.0) + greatest(1, ceil(CASE WHEN sums[n] <= 1 THEN 0 ELSE length(bin(sums[n] - 1)) END / 7.0))))::BIGINT AS bits
FROM l LEFT JOIN bits USING (stream, term) GROUP BY stream"""


S_BY_NAME = {16: S16, 26: S26}
