"""SQL for DuckDB that the twins of many queries start with, written from the definitions."""

from __future__ import annotations

VOC = r"""
w AS (SELECT doc_id, lang, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS word FROM documents),
voc AS (SELECT word, lang, count(*) AS n FROM w GROUP BY word, lang),
fs AS (SELECT word, lang, total AS n FROM (
  SELECT word, lang, row_number() OVER (PARTITION BY word ORDER BY n DESC, lang) AS k, CAST(sum(n) OVER (PARTITION BY word) AS BIGINT) AS total FROM voc) WHERE k = 1)"""

#: lv: word, level, node; nv: node, volume; path: word, level, node, volume.
PATHS = (
    VOC
    + """,
lv AS (SELECT word, n, least(length(word), 6) - k + 1 AS level, lang || '/' || left(word, k) AS node FROM fs, range(1, 7) r(k) WHERE k <= length(word)
  UNION ALL SELECT word, n, least(length(word), 6) + 1, lang FROM fs UNION ALL SELECT word, n, least(length(word), 6) + 2, '*' FROM fs),
nv AS (SELECT node, count(*) AS volume, CAST(sum(n) AS BIGINT) AS mass, sum(n * log2(n)) AS mass_log FROM lv GROUP BY node),
path AS (SELECT word, CAST(level AS INT) AS level, node, volume FROM lv JOIN nv USING (node) UNION ALL SELECT word, 0, word, 1 FROM fs)"""
)

SEGMENTS = r"""
cut AS (SELECT doc_id, lang, string_split_regex(text, '[.\n]+') AS parts FROM documents),
seg AS (SELECT * FROM (SELECT doc_id, lang, CAST(generate_subscripts(parts, 1) - 1 AS INT) AS seg_no, unnest(parts) AS segment FROM cut) WHERE trim(segment) <> ''),
tk AS (SELECT doc_id, seg_no, CAST(generate_subscripts(ws, 1) - 1 AS INT) AS pos, unnest(ws) AS word
  FROM (SELECT doc_id, seg_no, regexp_extract_all(lower(segment), '\p{L}+') AS ws FROM seg))"""

TERMS = (
    PATHS
    + ","
    + SEGMENTS
    + """,
stop AS (SELECT word FROM voc GROUP BY word ORDER BY sum(n) DESC, word LIMIT 200),
term AS (SELECT doc_id, seg_no, word, min(pos) AS pos FROM tk WHERE word NOT IN (SELECT word FROM stop) GROUP BY doc_id, seg_no, word),
ranked AS (SELECT doc_id, seg_no, word, pos, row_number() OVER (PARTITION BY doc_id, seg_no ORDER BY pos) AS i, count(*) OVER (PARTITION BY doc_id, seg_no) AS m FROM term)"""
)


def small(most: int) -> str:
    """p: doc_id, seg_no, m, i, level, node, volume of the problems of at most ``most`` terms; h: levels of each term."""
    return (
        TERMS
        + f""",
p AS (SELECT doc_id, seg_no, m, i, level, node, volume FROM ranked JOIN path USING (word) WHERE m <= {most})"""
    )


def choices(most: int) -> str:
    """c: every combination of levels l1..lk (-1 beyond m) with product, entropy h and squares q around mu."""
    name = [f"p{k}" for k in range(1, most + 1)]
    joins = " ".join(f"LEFT JOIN p {n} ON {n}.doc_id = p1.doc_id AND {n}.seg_no = p1.seg_no AND {n}.i = {k}" for k, n in enumerate(name[1:], 2))
    vols = [f"coalesce({n}.volume, 1)" for n in name]
    squares = " + ".join(f"CASE WHEN {n}.volume IS NULL THEN 0 ELSE pow(log2({n}.volume) - log2(@t) / p1.m, 2) END" for n in name)
    return f"""
c AS (SELECT p1.doc_id, p1.seg_no, p1.m, {", ".join(f"coalesce({n}.level, -1) AS l{k}" for k, n in enumerate(name, 1))},
  {" * ".join(f"{v}::DOUBLE" for v in vols)} AS product, {" + ".join(f"log2({v})" for v in vols)} AS h, {squares} AS q
  FROM p p1 {joins} WHERE p1.i = 1)"""


def levels(most: int, alias: str = "") -> str:
    """l1..lk as comma-joined text."""
    a = f"{alias}." if alias else ""
    parts = ", ".join(f"CASE WHEN {a}l{k} >= 0 THEN CAST({a}l{k} AS VARCHAR) END" for k in range(1, most + 1))
    return f"concat_ws(',', {parts})"


COST = "round(@a / (m * m) * pow(h - log2(@t), 2) + (1 - @a) / m * q, 9)"


def at(sql: str, t: int, alpha: float = 0.5) -> str:
    return sql.replace("@t", str(t)).replace("@a", str(alpha))
