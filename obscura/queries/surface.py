"""Queries: SQL functions, table function, engine chooser, similarity kept after sanitising."""

from __future__ import annotations

from pyspark.sql import functions as F

from obscura.catalog import table
from obscura.functions import cost, sqlfuncs
from obscura.operators import search, texts
from obscura.plans import chooser
from obscura.queries import solversql
from obscura.queries.detecting import docs, sentences
from obscura.queries.lexical import sample, sense
from obscura.queries.measuring import of_best
from obscura.queries.relational import SAMPLE_PATHS
from obscura.queries.searching import DOMAIN, LEAST, complete
from obscura.queries.solversql import CHOSEN, DESCENT, KEYS, SEG
from obscura.registry import query
from obscura.sources import sinks


@query("udtf_climb", SAMPLE_PATHS)
def udtf_climb(spark, d):
    sqlfuncs.register(spark)
    sample(spark, d).join(sense(spark, d).select("word", "lang"), "word").createOrReplaceTempView("obscura_sample")
    return spark.sql("SELECT s.word, c.level, c.node FROM obscura_sample s, LATERAL climb(s.word, s.lang) c")


@query(
    "udf_sql_functions",
    solversql.query("u AS (SELECT 1)", f"SELECT {KEYS}, array_to_string(lv, ',') AS levels, round(log2(product), 6) AS bits, round({solversql.RATED}, 6) + 0.0 AS cost FROM s0"),
)
def udf_sql_functions(spark, d):
    sqlfuncs.register(spark)
    sentences(spark, d).createOrReplaceTempView("obscura_problems")
    return spark.sql(
        "SELECT doc_id, seg_no, array_join(transform(l, x -> cast(x AS STRING)), ',') AS levels, round(log2(domain_size(vols, l)), 6) AS bits, round(round(gen_cost(vols, l, t, alpha), 9), 6) + 0.0 AS cost "
        "FROM (SELECT *, least_upper(vols, t) AS l FROM obscura_problems)"
    )


def chosen(objective):
    def run(spark, d):
        x = chooser.solve(sentences(spark, d), objective)
        return x.select("doc_id", "seg_no", cost.as_text(F.col("levels")).alias("levels"), "feasible", "exact")

    return run


query("chooser_min_domain", complete(DOMAIN))(chosen("domain"))
query("chooser_min_cost", complete(LEAST))(chosen("cost"))


@query("canonical_solutions", of_best("SELECT CAST(m AS INT) AS m, count(*) AS texts, round(avg(product), 6) AS domain, round(avg(cost), 6) AS cost FROM sol GROUP BY m"))
def canonical_solutions(spark, d):
    """Each distinct problem solved once and weighed by its copies: the same means as solving every sentence."""
    p = search.canonical(sentences(spark, d)).withColumn("pid", F.sha2(F.to_json("vols"), 256))
    x = search.measured(p, search.solve(p, "min_cost_dominance", keys=("pid",)), keys=("pid",)).where("feasible")
    mean = lambda c: F.round(F.sum(F.col(c) * F.col("copies")) / F.sum("copies"), 6).alias(c)
    return x.groupBy("m").agg(F.sum("copies").alias("texts"), mean("domain"), mean("cost"))


@query("udf_arrow_solver", LEAST)
def udf_arrow_solver(spark, d):
    """The exact search as a vectorised scalar function."""
    sqlfuncs.register(spark)
    sentences(spark, d).createOrReplaceTempView("obscura_problems")
    return spark.sql("SELECT doc_id, seg_no, array_join(transform(x.levels, l -> cast(l AS STRING)), ',') AS levels, x.feasible FROM (SELECT doc_id, seg_no, least_cost(vols, t, alpha) AS x FROM obscura_problems)")


@query(
    "udtf_neighbours",
    solversql.query(
        "x AS (SELECT pid, m, lv, unnest(range(1, 2 * m + 1)) AS x FROM s0), y AS (SELECT pid, lv, CASE WHEN x <= m THEN x ELSE x - m END AS i, CASE WHEN x <= m THEN -1 ELSE 1 END AS step FROM x)",
        f"SELECT {KEYS.replace('pid', 'y.pid')}, CAST(y.i - 1 AS INT) AS term, CAST(e.level AS INT) AS level FROM y JOIN e ON e.pid = y.pid AND e.i = y.i AND e.level = y.lv[y.i] + y.step",
    ),
)
def udtf_neighbours(spark, d):
    """The texts one step away from the start of each sentence, as rows of a table function."""
    sqlfuncs.register(spark)
    sentences(spark, d).createOrReplaceTempView("obscura_problems")
    return spark.sql("SELECT p.doc_id, p.seg_no, n.term, n.level FROM (SELECT doc_id, seg_no, vols, least_upper(vols, t) AS l FROM obscura_problems) p, LATERAL neighbours(p.l, transform(p.vols, v -> size(v))) n")


@query("udf_text_bits", solversql.query("u AS (SELECT 1)", "SELECT CAST(m AS INT) AS m, round(avg(h / 1e12), 6) AS bits FROM s0 GROUP BY m"))
def udf_text_bits(spark, d):
    """A grouped aggregate in Arrow batches: mean entropy of the starts by number of terms."""
    sqlfuncs.register(spark)
    sentences(spark, d).createOrReplaceTempView("obscura_problems")
    return spark.sql("SELECT m, round(mean_bits(bits), 6) AS bits FROM (SELECT m, log2(domain_size(vols, least_upper(vols, t))) AS bits FROM obscura_problems) GROUP BY m")


HASHES, PER_BAND = 32, 2


def band_links(sets, name: str):
    """(doc_id, linked) of (doc_id, words): whether the least document of one of its MinHash bands is at least 0.8 alike.

    Only pairs with the least document of a band are compared, so the number of pairs
    grows with the documents, whatever the size of a group of copies.
    """
    held = sinks.settled(sets.select("doc_id", F.array_sort(F.array_distinct("words")).alias("words")), name)
    least = lambda k: F.array_min(F.transform("words", lambda w: F.md5(F.concat(F.lit(f"{k}/"), w))))
    bands = F.array(*(F.concat(F.lit(f"{b}:"), *(least(b * PER_BAND + r) for r in range(PER_BAND))) for b in range(HASHES // PER_BAND)))
    spread = sinks.settled(held.where(F.size("words") > 0).select("doc_id", F.explode(bands).alias("band")), f"{name}-bands")
    first = spread.groupBy("band").agg(F.min("doc_id").alias("leader"), F.count(F.lit(1)).alias("n")).where("n > 1")
    pairs = spread.join(first, "band").where("doc_id <> leader").select("doc_id", "leader").distinct()
    both = pairs.join(held, "doc_id").join(held.select(F.col("doc_id").alias("leader"), F.col("words").alias("other")), "leader")
    shared = F.size(F.array_intersect("words", "other"))
    ok = both.where(5 * shared >= 4 * (F.size("words") + F.size("other") - shared))
    return ok.select("doc_id").distinct()


def links_sql(source: str, name: str) -> str:
    """CTEs: the same in SQL over ``source(doc_id, word)``; ``{name}`` has the linked documents."""
    mins = ", ".join(f"min(md5('{k}/' || word)) AS h{k}" for k in range(HASHES))
    bands = ", ".join(f"'{b}:' || " + " || ".join(f"h{b * PER_BAND + r}" for r in range(PER_BAND)) for b in range(HASHES // PER_BAND))
    return f"""{name}_s AS MATERIALIZED (SELECT DISTINCT doc_id, word FROM {source}), {name}_n AS (SELECT doc_id, count(*) AS n, {mins} FROM {name}_s GROUP BY doc_id),
    {name}_b AS MATERIALIZED (SELECT doc_id, unnest([{bands}]) AS band FROM {name}_n), {name}_f AS (SELECT band, min(doc_id) AS leader FROM {name}_b GROUP BY band),
    {name}_p AS MATERIALIZED (SELECT DISTINCT doc_id, leader FROM {name}_b JOIN {name}_f USING (band) WHERE doc_id <> leader),
    {name}_c AS (SELECT p.doc_id, p.leader, count(*) AS both FROM {name}_p p JOIN {name}_s a ON a.doc_id = p.doc_id JOIN {name}_s b ON b.doc_id = p.leader AND b.word = a.word GROUP BY ALL),
    {name} AS MATERIALIZED (SELECT DISTINCT c.doc_id FROM {name}_c c JOIN {name}_n a ON a.doc_id = c.doc_id JOIN {name}_n b ON b.doc_id = c.leader WHERE 5 * c.both >= 4 * (a.n + b.n - c.both))"""


@query(
    "similar_pairs_kept",
    solversql.query(
        f"""{DESCENT}, {CHOSEN},
    nw AS (SELECT ranked.doc_id, ranked.seg_no, ranked.word, path.node FROM ch JOIN ranked ON ranked.doc_id * {SEG} + ranked.seg_no = ch.pid AND ranked.i = ch.i JOIN path ON path.word = ranked.word AND path.level = ch.level),
    gw AS (SELECT tk.doc_id, coalesce(nw.node, tk.word) AS word FROM tk LEFT JOIN nw USING (doc_id, seg_no, word)),
    {links_sql("(SELECT doc_id, word FROM tk)", "lo")}, {links_sql("gw", "lg")}""",
        """SELECT 'original' AS state, count(*) AS linked FROM lo UNION ALL SELECT 'generalised', count(*) FROM lg
    UNION ALL SELECT 'both', count(*) FROM lo JOIN lg USING (doc_id)""",
    ),
)
def similar_pairs_kept(spark, d):
    """Documents with a near copy by their words (Jaccard of at least 0.8), before and after sanitising by the descent, and in both states."""
    p = sentences(spark, d)
    x = p.join(search.solve(p, "hillclimb"), ["doc_id", "seg_no"])
    swap = x.select("doc_id", "seg_no", F.explode(F.arrays_zip("terms", texts.chosen_nodes(F.col("levels"), F.col("nodes")).alias("to"))).alias("z")).select("doc_id", "seg_no", F.col("z.terms").alias("word"), "z.to")
    tok = texts.tokens(texts.segments(docs(spark, d))).select("doc_id", "seg_no", "word")
    after = tok.join(swap, ["doc_id", "seg_no", "word"], "left").select("doc_id", F.coalesce("to", "word").alias("word")).groupBy("doc_id").agg(F.collect_set("word").alias("words"))
    before = tok.groupBy("doc_id").agg(F.collect_set("word").alias("words"))
    lo, lg = sinks.settled(band_links(before, "original"), "linked"), sinks.settled(band_links(after, "generalised"), "linked")
    n = lambda df, state: df.agg(F.count(F.lit(1)).alias("linked")).select(F.lit(state).alias("state"), "linked")
    return n(lo, "original").unionByName(n(lg, "generalised")).unionByName(n(lo.join(lg, "doc_id"), "both"))


@query("wl_scale", solversql.query(DESCENT, "SELECT count(*) AS texts, count(*) FILTER (WHERE cost < 1e300) AS protected, sum(list_sum(lv))::BIGINT AS climbed FROM sol"))
def wl_scale(spark, d):
    """Every sentence of the corpus through the whole path, whatever its number of terms: descent, t = 16."""
    x = search.solve(sentences(spark, d), "hillclimb")
    climbed = F.aggregate("levels", F.lit(0).cast("bigint"), lambda a, l: a + l)
    return x.agg(F.count(F.lit(1)).alias("texts"), F.count(F.when(F.col("feasible"), 1)).alias("protected"), F.sum(climbed).alias("climbed"))
