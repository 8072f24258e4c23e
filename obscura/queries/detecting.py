"""Queries: segments, tokens, detection of sensitive terms, problems, printing."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from obscura.catalog import table
from obscura.operators import lexicon, search, texts
from obscura.queries import solversql
from obscura.queries.lexsql import SEGMENTS, TERMS, VOC
from obscura.queries.solversql import CHOSEN, LEAST_COST, SEG, SENTENCES
from obscura.registry import query


def docs(spark, d) -> DataFrame:
    return table(spark, d, "documents")


@query("segments_sentence", f"WITH {SEGMENTS} SELECT doc_id, seg_no, segment FROM seg")
def segments_sentence(spark, d):
    return texts.segments(docs(spark, d)).select("doc_id", "seg_no", "segment")


@query(
    "segments_paragraph",
    r"""SELECT * FROM (SELECT doc_id, CAST(generate_subscripts(parts, 1) - 1 AS INT) AS seg_no, unnest(parts) AS segment
    FROM (SELECT doc_id, string_split_regex(text, '\n+') AS parts FROM documents)) WHERE trim(segment) <> ''""",
)
def segments_paragraph(spark, d):
    return texts.segments(docs(spark, d), "paragraph").select("doc_id", "seg_no", "segment")


@query("token_stream", f"WITH {SEGMENTS} SELECT doc_id, seg_no, pos, word FROM tk")
def token_stream(spark, d):
    return texts.tokens(texts.segments(docs(spark, d)))


@query(
    "sensitive_dictionary",
    r"""SELECT doc_id, word, count(*) AS n FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS word FROM documents)
    WHERE word IN (SELECT unnest(regexp_extract_all(lower(text), '\p{L}+')) FROM benchmark) GROUP BY doc_id, word""",
)
def sensitive_dictionary(spark, d):
    """Words of documents that the ontology of another corpus (the benchmark texts) holds."""
    words = docs(spark, d).select("doc_id", F.explode(lexicon.words_of(F.col("text"))).alias("word"))
    known = table(spark, d, "benchmark").select(F.explode(lexicon.words_of(F.col("text"))).alias("word")).distinct()
    return words.groupBy("doc_id", "word").agg(F.count(F.lit(1)).alias("n")).join(known, "word", "left_semi").select("doc_id", "word", "n")


@query(
    "sensitive_patterns",
    " UNION ALL ".join(f"SELECT doc_id, '{k}' AS kind, unnest(regexp_extract_all(text, '{p}')) AS found FROM documents" for k, p in texts.PATTERNS.items()),
)
def sensitive_patterns(spark, d):
    hits = F.array(*(F.struct(F.lit(k).alias("kind"), F.regexp_extract_all("text", F.lit(p), F.lit(0)).alias("found")) for k, p in texts.JAVA_PATTERNS.items()))
    kinds = docs(spark, d).select("doc_id", F.explode(hits).alias("h"))
    return kinds.select("doc_id", "h.kind", F.explode("h.found").alias("found"))


@query(
    "sensitive_rare",
    f"WITH {VOC}, df AS (SELECT word FROM w GROUP BY word HAVING count(DISTINCT doc_id) <= 2) SELECT doc_id, word, count(*) AS n FROM w JOIN df USING (word) GROUP BY doc_id, word",
)
def sensitive_rare(spark, d):
    """Words of at most two documents."""
    per = docs(spark, d).select("doc_id", F.explode(lexicon.words_of(F.col("text"))).alias("word")).groupBy("doc_id", "word").agg(F.count(F.lit(1)).alias("n"))
    rare = per.groupBy("word").agg(F.count(F.lit(1)).alias("k")).where("k <= 2").select("word")
    return per.join(rare, "word").select("doc_id", "word", "n")


@query("sensitive_content", f"WITH {TERMS} SELECT doc_id, seg_no, word, pos FROM term")
def sensitive_content(spark, d):
    return texts.content_terms(texts.tokens(texts.segments(docs(spark, d))), lexicon.vocabulary(docs(spark, d)))


REPORT = """
rec AS (SELECT c_custkey AS rec_id, n_name AS nation, r_name AS region, c_mktsegment AS segment FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
rep AS (SELECT o_orderkey, nation, segment, o_orderpriority AS priority, strftime(o_orderdate, '%Y-%m') AS month FROM orders JOIN rec ON o_custkey = rec_id)"""


def records(spark, d) -> DataFrame:
    c, n, r = (table(spark, d, x) for x in ("customer", "nation", "region"))
    full = c.join(F.broadcast(n), c["c_nationkey"] == n["n_nationkey"]).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return full.select(F.col("c_custkey").alias("rec_id"), F.col("n_name").alias("nation"), F.col("r_name").alias("region"), F.col("c_mktsegment").alias("segment"))


def reports(spark, d) -> DataFrame:
    """A text of four words for each order: nation, segment, priority and month."""
    o = table(spark, d, "orders")
    month = F.date_format("o_orderdate", "yyyy-MM").alias("month")
    return o.join(records(spark, d), o["o_custkey"] == F.col("rec_id")).select("o_orderkey", "nation", "segment", F.col("o_orderpriority").alias("priority"), month)


@query(
    "sensitive_external",
    f"""WITH {REPORT}, t AS (SELECT o_orderkey, unnest([nation, segment, priority, month]) AS term FROM rep)
    SELECT o_orderkey, term FROM t WHERE term IN (SELECT nation FROM rec UNION SELECT region FROM rec UNION SELECT segment FROM rec)""",
)
def sensitive_external(spark, d):
    """Words of reports that some record of the external table holds."""
    terms = reports(spark, d).select("o_orderkey", F.explode(F.array("nation", "segment", "priority", "month")).alias("term"))
    held = records(spark, d).select(F.explode(F.array("nation", "region", "segment")).alias("term")).distinct()
    return terms.join(held, "term", "left_semi").select("o_orderkey", "term")


@query(
    "phrase_terms",
    r"""WITH r AS (SELECT l_orderkey, 'order of ' || string_agg(p_name, ' and ' ORDER BY l_linenumber, l_partkey) AS report FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey),
    w AS (SELECT l_orderkey, regexp_extract_all(lower(report), '\p{L}+') AS x FROM r),
    b AS (SELECT l_orderkey, CAST(i - 1 AS INT) AS pos, x[i] || ' ' || x[i + 1] AS phrase FROM (SELECT l_orderkey, x, unnest(range(1, len(x))) AS i FROM w))
    SELECT l_orderkey, pos, phrase FROM b WHERE phrase IN (SELECT lower(p_name) FROM part)""",
)
def phrase_terms(spark, d):
    """Two-word part names found in texts that list the parts of an order."""
    li, part = table(spark, d, "lineitem"), table(spark, d, "part")
    named = li.join(part, li["l_partkey"] == part["p_partkey"]).groupBy("l_orderkey").agg(F.sort_array(F.collect_list(F.struct("l_linenumber", "l_partkey", "p_name"))).alias("x"))
    report = F.concat(F.lit("order of "), F.array_join(F.transform("x", lambda x: x["p_name"]), " and "))
    words = named.select("l_orderkey", lexicon.words_of(report).alias("w"))
    pairs = F.transform(F.sequence(F.lit(0), F.size("w") - 2), lambda i: F.concat_ws(" ", F.get("w", i), F.get("w", i + 1)))
    found = words.where(F.size("w") > 1).select("l_orderkey", F.posexplode(pairs).alias("pos", "phrase"))
    return found.join(part.select(F.lower("p_name").alias("phrase")).distinct(), "phrase", "left_semi").select("l_orderkey", "pos", "phrase")


@query(
    "problems",
    f"""WITH {TERMS}, v AS (SELECT word, string_agg(CAST(volume AS VARCHAR), ',' ORDER BY level) AS vols FROM path GROUP BY word)
    SELECT doc_id, seg_no, CAST(m AS INT) AS m, string_agg(word, ' ' ORDER BY pos) AS terms, string_agg(vols, ';' ORDER BY pos) AS vols FROM ranked JOIN v USING (word) GROUP BY ALL""",
)
def problems(spark, d):
    p = texts.lexical_problems(docs(spark, d), parts=("terms",))
    vols = F.array_join(F.transform("vols", lambda v: F.array_join(F.transform(v, lambda x: x.cast("string")), ",")), ";")
    return p.select("doc_id", "seg_no", "m", F.array_join("terms", " ").alias("terms"), vols.alias("vols"))


@query(
    "canonical_problems",
    f"""WITH {SENTENCES}, v AS (SELECT pid, i, m, list(volume ORDER BY level) AS vols FROM p GROUP BY ALL), s AS (SELECT pid, m, list(vols ORDER BY vols) AS x FROM v GROUP BY ALL)
    SELECT CAST(m AS INT) AS m, array_to_string(list_transform(x, lambda y: array_to_string(y, ',')), ';') AS vols, count(*) AS copies FROM s GROUP BY ALL""",
)
def canonical_problems(spark, d):
    p = search.canonical(sentences(spark, d, parts=()))
    vols = F.array_join(F.transform("vols", lambda v: F.array_join(F.transform(v, lambda x: x.cast("string")), ",")), ";")
    return p.select("m", vols.alias("vols"), "copies")


PIECES = r"""pc AS (SELECT doc_id, seg_no, CAST(generate_subscripts(ps, 1) AS INT) AS pos, unnest(ps) AS piece
  FROM (SELECT doc_id, seg_no, regexp_extract_all(CASE WHEN length(lower(segment)) = length(segment) THEN segment ELSE lower(segment) END, '\p{L}+|\P{L}+') AS ps FROM seg))"""


@query(
    "render_generalised",
    solversql.query(
        f"""{LEAST_COST}, {CHOSEN},
    n AS (SELECT ranked.doc_id, ranked.seg_no, word, path.node FROM ch JOIN ranked ON ranked.doc_id * {SEG} + ranked.seg_no = ch.pid AND ranked.i = ch.i JOIN path USING (word) WHERE path.level = ch.level),
    {PIECES}""",
        f"""SELECT pc.doc_id, pc.seg_no, string_agg(coalesce(n.node, piece), '' ORDER BY pos) AS text FROM pc JOIN sol ON pc.doc_id * {SEG} + pc.seg_no = sol.pid
    LEFT JOIN n ON n.doc_id = pc.doc_id AND n.seg_no = pc.seg_no AND n.word = lower(piece) GROUP BY ALL""",
    ),
)
def render_generalised(spark, d):
    """Every sentence with its content words replaced by the optimal ancestors for t = 16; case, marks and spaces stay."""
    p = sentences(spark, d, parts=("terms", "nodes"), packed=True)
    solved = search.solve(p, "min_cost_dominance", keep=("terms", "nodes")).where("feasible")
    both = texts.segments(docs(spark, d)).select("doc_id", "seg_no", "segment").join(solved, ["doc_id", "seg_no"])
    return both.select("doc_id", "seg_no", texts.render(F.col("segment"), F.col("terms"), texts.chosen_nodes(F.col("levels"), F.col("nodes"))).alias("text"))


def sentences(spark, d, t: int = 16, alpha: float = 0.5, parts: tuple[str, ...] = texts.PARTS, packed: bool = False) -> DataFrame:
    """Problems of all sentences that have a content word, with those ``parts`` that a query uses; ``packed`` for the kernels alone."""
    return search.with_target(texts.lexical_problems(docs(spark, d), parts=parts, packed=packed), t, alpha)


def small_problems(spark, d, t: int = 16, alpha: float = 0.5, most: int = 3, parts: tuple[str, ...] = texts.PARTS) -> DataFrame:
    """Problems of at most ``most`` terms, for searches without any cut."""
    return search.with_target(texts.lexical_problems(docs(spark, d), most=most, parts=parts), t, alpha)
