"""Queries: vocabulary, trees, paths, volumes, domains, probabilities."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from obscura.catalog import table
from obscura.operators import lexicon, trees
from obscura.operators.texts import PATTERNS
from obscura.queries.lexsql import PATHS, VOC
from obscura.registry import query


def sense(spark, d) -> DataFrame:
    return lexicon.first_sense(lexicon.vocabulary(table(spark, d, "documents")))


def geo(spark, d) -> DataFrame:
    return trees.geo_edges(*(table(spark, d, n) for n in ("customer", "nation", "region")))


@query("vocabulary", f"WITH {VOC} SELECT word, lang, n FROM voc")
def vocabulary(spark, d):
    return lexicon.vocabulary(table(spark, d, "documents"))


@query("first_sense", f"WITH {VOC} SELECT word, lang, n FROM fs")
def first_sense(spark, d):
    return sense(spark, d)


@query(
    "edges_lexical",
    f"WITH {PATHS}, s AS (SELECT word, level, node FROM lv UNION ALL SELECT word, 0, word FROM fs) "
    "SELECT DISTINCT a.node AS child, b.node AS parent FROM s a JOIN s b ON a.word = b.word AND b.level = a.level + 1",
)
def edges_lexical(spark, d):
    up = lexicon.levels(F.col("word"), F.col("lang"))
    chain = sense(spark, d).select(F.concat(F.array("word"), up).alias("x"))
    pairs = F.zip_with(F.slice("x", F.lit(1), F.size("x") - 1), F.slice("x", F.lit(2), F.size("x") - 1), lambda a, b: F.struct(a.alias("child"), b.alias("parent")))
    return chain.select(F.explode(pairs).alias("e")).select("e.*").distinct()


GEO = """
e AS (SELECT 'c' || c_custkey AS child, n_name AS parent FROM customer JOIN nation ON c_nationkey = n_nationkey
  UNION SELECT n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
  UNION SELECT r_name, '*' FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"""


@query("edges_geo", f"WITH {GEO} SELECT child, parent FROM e")
def edges_geo(spark, d):
    return geo(spark, d)


PRODUCT = """
e AS (SELECT 'p' || p_partkey AS child, p_name AS parent FROM part UNION SELECT p_name, split_part(p_name, ' ', -1) FROM part
  UNION SELECT split_part(p_name, ' ', -1), '*' FROM part)"""


@query("edges_product", f"WITH {PRODUCT} SELECT child, parent FROM e")
def edges_product(spark, d):
    return trees.product_edges(table(spark, d, "part"))


@query(
    "edges_calendar",
    """SELECT DISTINCT unnest([{c: strftime(x, '%Y-%m-%d'), p: strftime(x, '%Y-%m')}, {c: strftime(x, '%Y-%m'), p: year(x) || '-Q' || quarter(x)},
      {c: year(x) || '-Q' || quarter(x), p: CAST(year(x) AS VARCHAR)}, {c: CAST(year(x) AS VARCHAR), p: '*'}]) AS s FROM (SELECT o_orderdate AS x FROM orders)""".join(
        ["SELECT s.c AS child, s.p AS parent FROM (", ")"]
    ),
)
def edges_calendar(spark, d):
    return trees.calendar_edges(table(spark, d, "orders"), "o_orderdate")


def found_sql(kind: str) -> str:
    return f"SELECT unnest(regexp_extract_all(text, '{PATTERNS[kind]}')) AS x FROM documents"


@query(
    "edges_contact",
    rf"""WITH i AS (SELECT x, string_split(x, '.') AS s FROM ({found_sql("ip")})),
    c AS (SELECT x, s[1] || '.' || s[2] || '.' || s[3] || '.*' AS a, s[1] || '.' || s[2] || '.*' AS b, s[1] || '.*' AS z FROM i),
    m AS (SELECT x, split_part(x, '@', -1) AS dom, '*.' || split_part(x, '.', -1) AS top FROM ({found_sql("email")})),
    ph AS (SELECT x, regexp_replace(x, '[^\d+]', '', 'g') AS n FROM ({found_sql("phone")}))
    SELECT x AS child, a AS parent FROM c UNION SELECT a, b FROM c UNION SELECT b, z FROM c UNION SELECT z, '*ip' FROM c
    UNION SELECT x, dom FROM m UNION SELECT dom, top FROM m UNION SELECT top, '*mail' FROM m
    UNION SELECT x, left(n, 6) || '*' FROM ph UNION SELECT left(n, 6) || '*', left(n, 3) || '*' FROM ph UNION SELECT left(n, 3) || '*', '*phone' FROM ph""",
)
def edges_contact(spark, d):
    return trees.contact_edges(table(spark, d, "documents"))


@query(
    "edges_user",
    """WITH b AS (SELECT 'u' || c_custkey AS u, c_mktsegment || '/' || CAST(floor(c_acctbal / 1000) AS BIGINT) AS band, c_mktsegment AS seg FROM customer)
    SELECT u AS child, band AS parent FROM b UNION SELECT band, seg FROM b UNION SELECT seg, '*' FROM b""",
)
def edges_user(spark, d):
    return trees.user_edges(table(spark, d, "customer"))


@query(
    "edges_web",
    r"""WITH u AS (SELECT url, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, regexp_extract(url, '^https?://[^/?#]+/([^/?#]+)', 1) AS sec FROM pages WHERE url IS NOT NULL),
    v AS (SELECT url, host || '/' || sec AS section, host, regexp_extract(host, '([^.]+\.[^.]+)$', 1) AS domain FROM u)
    SELECT child, parent FROM (SELECT url AS child, section AS parent FROM v UNION SELECT section, host FROM v UNION SELECT host, domain FROM v UNION SELECT domain, '*' FROM v)
    WHERE child <> parent""",
)
def edges_web(spark, d):
    return trees.web_edges(table(spark, d, "pages"))


@query(
    "paths_lexical",
    f"WITH {PATHS} SELECT word AS term, string_agg(node, ' ' ORDER BY level) AS nodes, string_agg(CAST(volume AS VARCHAR), ',' ORDER BY level) AS volumes FROM path GROUP BY word",
)
def paths_lexical(spark, d):
    p = lexicon.paths(sense(spark, d))
    text = lambda f: F.transform("path", lambda x: x[f].cast("string"))
    return p.select("term", F.array_join(text("node"), " ").alias("nodes"), F.array_join(text("volume"), ",").alias("volumes"))


CLOSED = """r AS (SELECT child AS term, 0 AS level, child AS node FROM e WHERE child NOT IN (SELECT parent FROM e)
  UNION ALL SELECT r.term, r.level + 1, e.parent FROM r JOIN e ON e.child = r.node)"""


@query("paths_closure", f"WITH RECURSIVE {GEO}, {CLOSED} SELECT term, CAST(level AS INT) AS level, node FROM r")
def paths_closure(spark, d):
    return trees.closure(geo(spark, d))


@query(
    "tree_violations",
    f"""WITH {PRODUCT} SELECT 'parents' AS kind, child AS node FROM e GROUP BY child HAVING count(*) > 1 UNION ALL SELECT 'loop', child FROM e WHERE child = parent
    UNION ALL SELECT DISTINCT 'root', parent FROM e WHERE parent NOT IN (SELECT child FROM e)""",
)
def tree_violations(spark, d):
    return trees.violations(trees.product_edges(table(spark, d, "part")))


@query("volumes_lexical", f"WITH {PATHS} SELECT node, volume FROM nv")
def volumes_lexical(spark, d):
    return lexicon.nodes(sense(spark, d)).select("node", "volume")


@query(
    "volumes_geo",
    """SELECT r_name AS node, count(*) AS volume FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1
    UNION ALL SELECT n_name, count(*) FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1 UNION ALL SELECT '*', count(*) FROM customer
    UNION ALL SELECT 'c' || c_custkey, 1 FROM customer""",
)
def volumes_geo(spark, d):
    return trees.volumes(trees.closure(geo(spark, d)))


@query(
    "volumes_product",
    """SELECT p_name AS node, count(*) AS volume FROM part GROUP BY 1 UNION ALL SELECT split_part(p_name, ' ', -1), count(*) FROM part GROUP BY 1
    UNION ALL SELECT '*', count(*) FROM part UNION ALL SELECT 'p' || p_partkey, 1 FROM part""",
)
def volumes_product(spark, d):
    return trees.volumes(trees.closure(trees.product_edges(table(spark, d, "part"))))


@query("volumes_same_depth", f"WITH {PATHS} SELECT node, CAST(least(length(word), 6) AS INT) AS depth, count(*) AS volume FROM lv GROUP BY ALL")
def volumes_same_depth(spark, d):
    return lexicon.nodes(sense(spark, d), same_depth=True).select("node", "depth", "volume")


@query(
    "volumes_dag",
    f"""WITH {VOC}, s AS (SELECT word, lang || '/' || left(word, k) AS node FROM voc, range(1, 7) r(k) WHERE k <= length(word) UNION ALL SELECT word, lang FROM voc UNION ALL SELECT word, '*' FROM voc)
    SELECT node, count(DISTINCT word) AS volume FROM s GROUP BY node""",
)
def volumes_dag(spark, d):
    voc = lexicon.vocabulary(table(spark, d, "documents"))
    every = voc.select("word", F.explode(lexicon.levels(F.col("word"), F.col("lang"))).alias("node"))
    return every.groupBy("node").agg(F.countDistinct("word").alias("volume"))


@query("volumes_dag_sketch")
def volumes_dag_sketch(spark, d):
    """Mergeable sketches in place of exact sets; tests hold the error against ``volumes_dag``."""
    voc = lexicon.vocabulary(table(spark, d, "documents"))
    every = voc.select("word", F.explode(lexicon.levels(F.col("word"), F.col("lang"))).alias("node"))
    return every.groupBy("node").agg(F.hll_sketch_estimate(F.hll_sketch_agg("word", F.lit(14))).alias("volume"))


@query("volume_paths", f"WITH {PATHS} SELECT volumes, count(*) AS words FROM (SELECT word, string_agg(CAST(volume AS VARCHAR), ',' ORDER BY level) AS volumes FROM path GROUP BY word) GROUP BY volumes")
def volume_paths(spark, d):
    vols = F.array_join(F.transform("path", lambda x: x["volume"].cast("string")), ",").alias("volumes")
    return lexicon.paths(sense(spark, d)).select(vols).groupBy("volumes").agg(F.count(F.lit(1)).alias("words"))


@query("word_domain", f"WITH RECURSIVE {GEO}, {CLOSED} SELECT node, term FROM r")
def word_domain(spark, d):
    """The base terms below each node, a row each."""
    return trees.closure(geo(spark, d)).select("node", "term")


@query(
    "generalises",
    """SELECT n_name, r_name, count(c_custkey) AS members, bool_and(n_regionkey = r_regionkey) AS below FROM nation CROSS JOIN region LEFT JOIN customer ON c_nationkey = n_nationkey GROUP BY ALL""",
)
def generalises(spark, d):
    """Whether each region generalises each nation: all its customers lie below the region."""
    closed = trees.closure(geo(spark, d))
    members = closed.where("level = 1").select("term", F.col("node").alias("n_name"))
    above = closed.where("level = 2").select("term", F.col("node").alias("above"))
    nations = table(spark, d, "nation").select("n_name").join(F.broadcast(table(spark, d, "region").select("r_name")))
    full = nations.join(members, "n_name", "left").join(above, "term", "left")
    empty = table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_name", F.col("r_name").alias("home"))
    own = F.coalesce(F.col("above"), F.col("home")) == F.col("r_name")
    return full.join(F.broadcast(empty), "n_name").groupBy("n_name", "r_name").agg(F.count("term").alias("members"), F.bool_and(own).alias("below"))


@query("local_prob_uniform", f"WITH {PATHS} SELECT node, round(1.0 / volume, 9) AS p FROM nv")
def local_prob_uniform(spark, d):
    return lexicon.nodes(sense(spark, d)).select("node", F.round(1 / F.col("volume"), 9).alias("p"))


@query("local_prob_corpus", f"WITH {PATHS} SELECT word, lv.node, round(n * 1.0 / mass, 9) AS p FROM lv JOIN nv USING (node)")
def local_prob_corpus(spark, d):
    s = sense(spark, d)
    below = s.select("word", "n", F.explode(lexicon.levels(F.col("word"), F.col("lang"))).alias("node"))
    upper, nodes = lexicon.is_upper(F.col("node")), lexicon.nodes(s).select("node", "mass")
    both = below.where(upper).join(F.broadcast(nodes.where(upper)), "node").unionByName(below.where(~upper).join(nodes.where(~upper), "node"))
    return both.select("word", "node", F.round(F.col("n") / F.col("mass"), 9).alias("p"))


@query("node_entropy", f"WITH {PATHS} SELECT node, round(log2(volume), 6) AS bits FROM nv")
def node_entropy(spark, d):
    return lexicon.nodes(sense(spark, d)).select("node", F.round(F.log2("volume"), 6).alias("bits"))


@query(
    "node_entropy_corpus",
    f"WITH {PATHS} SELECT node, round(sum(-(n * 1.0 / mass) * log2(n * 1.0 / mass)), 6) + 0.0 AS bits FROM lv JOIN nv USING (node) GROUP BY node",
)
def node_entropy_corpus(spark, d):
    return lexicon.nodes(sense(spark, d)).select("node", (F.round(lexicon.node_entropy(), 6) + 0.0).alias("bits"))


SAMPLE = "SELECT word FROM fs WHERE lang = 'en' AND length(word) >= 5 ORDER BY md5(word), word LIMIT 50"


def sample(spark, d, n: int = 50) -> DataFrame:
    """The first ``n`` English words of a path of common height, in the order of their digest."""
    return sense(spark, d).where("lang = 'en' and length(word) >= 5").orderBy(F.md5("word"), "word").limit(n).select("word")


@query("word_sample", f"WITH {VOC} {SAMPLE}")
def word_sample(spark, d):
    return sample(spark, d)
