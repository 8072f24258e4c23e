"""Queries: the searches and their baselines over the sentences of the corpus.

Only searches without any cut take sentences of at most three content words.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from obscura.catalog import table
from obscura.functions import cost
from obscura.operators import kernels, search
from obscura.queries import solversql
from obscura.queries.detecting import docs, sentences, small_problems
from obscura.queries.lexsql import COST, at, choices, levels, small
from obscura.queries.solversql import DESCENT, KEYS, LEAST_COST, LEAST_DOMAIN, SENTENCES
from obscura.registry import query

MOST, T, ALPHA = 3, 16, 0.5
BASE = f"WITH {small(MOST)}, {choices(MOST)}"
ROOTS = ", ".join(f"max(l{k}) AS r{k}" for k in range(1, MOST + 1))
ROOT_LEVELS = "concat_ws(',', " + ", ".join(f"CASE WHEN r{k} >= 0 THEN CAST(r{k} AS VARCHAR) END" for k in range(1, MOST + 1)) + ")"


def every_choice(value: str, t: int = T, alpha: float = ALPHA) -> str:
    """Best feasible of all combinations by ``value``; all roots where nothing is feasible."""
    order = ", ".join(f"l{k}" for k in range(1, MOST + 1))
    return at(
        f"""{BASE}, b AS (SELECT doc_id, seg_no, {order} FROM (SELECT *, row_number() OVER (PARTITION BY doc_id, seg_no ORDER BY {value}, {order}) AS k FROM c WHERE product >= @t) WHERE k = 1),
    r AS (SELECT doc_id, seg_no, {ROOTS} FROM c GROUP BY doc_id, seg_no)
    SELECT doc_id, seg_no, CASE WHEN b.l1 IS NULL THEN {ROOT_LEVELS} ELSE {levels(MOST, 'b')} END AS levels, b.l1 IS NOT NULL AS feasible FROM r LEFT JOIN b USING (doc_id, seg_no)""",
        t,
        alpha,
    )


DOMAIN_BRUTE, COST_BRUTE = every_choice("product"), every_choice(COST)
DOMAIN, LEAST = solversql.query(LEAST_DOMAIN, solversql.shown()), solversql.query(LEAST_COST, solversql.shown())


def shown(df: DataFrame) -> DataFrame:
    return df.select("doc_id", "seg_no", cost.as_text(F.col("levels")).alias("levels"), "feasible")


def kernel(method, **options):
    """A method over all sentences, with ``exact``: whether the search was complete."""
    return lambda spark, d: search.solve(sentences(spark, d, parts=(), packed=True), method, **options).select("doc_id", "seg_no", cost.as_text(F.col("levels")).alias("levels"), "feasible", "exact")


def complete(sql: str) -> str:
    """The twin says that a search was complete."""
    return f"SELECT *, true AS exact FROM ({sql})"


query("min_domain_brute", DOMAIN_BRUTE)(lambda spark, d: shown(search.brute(small_problems(spark, d, parts=()), "domain", MOST)))
query("min_domain_dfs_uncut", DOMAIN_BRUTE)(lambda spark, d: shown(search.solve(small_problems(spark, d, parts=()), "min_domain_dfs", prune="none")))
query("min_domain_blocks", DOMAIN_BRUTE)(lambda spark, d: shown(search.solve(small_problems(spark, d, parts=()), "min_domain_brute")))
query("min_cost_brute", COST_BRUTE)(lambda spark, d: shown(search.brute(small_problems(spark, d, parts=()), "cost", MOST)))
query("min_cost_blocks", COST_BRUTE)(lambda spark, d: shown(search.solve(small_problems(spark, d, parts=()), "min_cost_brute")))
query("min_domain_relational", DOMAIN)(lambda spark, d: shown(search.relational(sentences(spark, d, parts=()), "domain")))
query("min_domain_dfs", complete(DOMAIN))(kernel("min_domain_dfs"))
query("min_domain_dfs_full", complete(DOMAIN))(kernel("min_domain_dfs", prune="full"))
query("min_domain_dp", complete(DOMAIN))(kernel("min_domain_dp"))
query("min_cost_relational", LEAST)(lambda spark, d: shown(search.relational(sentences(spark, d, parts=()), "cost")))
query("min_cost_dfs", complete(LEAST))(kernel("min_cost_dfs"))
query("min_cost_dfs_seeded", complete(LEAST))(kernel("min_cost_dfs", prune="seeded"))
query("min_cost_dfs_full", complete(LEAST))(kernel("min_cost_dfs", prune="full"))
query("min_cost_dominance", complete(LEAST))(kernel("min_cost_dominance"))


def nodes_of_cuts(spark, d, method: str, cuts: tuple[str, ...]) -> DataFrame:
    """Nodes visited under each cut, over the sentences that a search without cuts can take."""
    p = small_problems(spark, d, parts=())
    runs = [search.solve(p, method, prune=c).groupBy().agg(F.sum("visited").alias("visited")).withColumn("prune", F.lit(c)) for c in cuts]
    return reduce(DataFrame.unionByName, runs)


@query("min_domain_prune_counts")
def min_domain_prune_counts(spark, d):
    """The optimum is the same under each cut (see tests)."""
    return nodes_of_cuts(spark, d, "min_domain_dfs", ("none", "bound", "bound_stop", "full"))


@query("min_cost_prune_counts")
def min_cost_prune_counts(spark, d):
    return nodes_of_cuts(spark, d, "min_cost_dfs", ("none", "reached", "local", "both", "seeded", "full"))


@query(
    "infeasible_segments",
    f"""WITH {SENTENCES}, top AS (SELECT pid, i, max(volume)::DOUBLE AS v FROM p GROUP BY pid, i)
    SELECT {KEYS}, product(v) AS reach FROM top GROUP BY pid HAVING product(v) < 1000000000""",
)
def infeasible_segments(spark, d):
    """Sentences whose roots together stay below t (a large t here)."""
    p = sentences(spark, d, 1_000_000_000, parts=())
    reach = cost.domain_size(F.transform("vols", lambda v: F.element_at(v, -1)))
    return p.withColumn("reach", reach).where(F.col("reach") < F.col("t")).select("doc_id", "seg_no", "reach")


#: Numbers of a subset-product problem, and the product asked for.
PARTS, PRODUCT = 8, 720


@query(
    "subset_product",
    f"""WITH RECURSIVE s AS (SELECT (row_number() OVER (ORDER BY p_partkey) - 1) AS n, p_size::BIGINT AS a FROM part WHERE p_size > 1),
    k AS (SELECT n // {PARTS} AS pid, n % {PARTS} + 1 AS i, a FROM s), m AS (SELECT pid, max(i) AS m FROM k GROUP BY pid),
    r AS (SELECT pid, 0::BIGINT AS i, 1::BIGINT AS product FROM m UNION SELECT r.pid, k.i, unnest([r.product, r.product * k.a]) FROM r JOIN k ON k.pid = r.pid AND k.i = r.i + 1),
    f AS (SELECT r.pid, product FROM r JOIN m ON m.pid = r.pid AND r.i = m.m)
    SELECT pid, bool_or(product = {PRODUCT}) AS has_subset, CAST(min(CASE WHEN product >= {PRODUCT} THEN product END) AS DOUBLE) AS domain FROM f GROUP BY pid""",
)
def subset_product(spark, d):
    """Does a subset of eight part sizes multiply to 720? All parts, eight a problem, as least-domain problems with paths (1, a)."""
    sizes = table(spark, d, "part").where("p_size > 1").select("p_partkey", F.col("p_size").cast("bigint").alias("a"))
    ranked = search.numbered(sizes, "p_partkey")
    keyed = ranked.select(F.floor(F.col("n") / PARTS).alias("pid"), (F.col("n") % PARTS).alias("i"), "a")
    rows = keyed.groupBy("pid").agg(F.sort_array(F.collect_list(F.struct("i", "a"))).alias("x"))
    p = rows.select("pid", F.transform("x", lambda x: F.array(F.lit(1).cast("bigint"), x["a"])).alias("vols"), F.size("x").alias("m"))
    p = search.with_target(p, PRODUCT)
    both = p.join(search.solve(p, "min_domain_dp", keys=("pid",)), "pid")
    domain = cost.domain_size(cost.picked(F.col("levels"), F.col("vols")))
    return both.select("pid", (domain == PRODUCT).alias("has_subset"), F.when(F.col("feasible"), domain).alias("domain"))


# -- heuristic ------------------------------------------------------------------

START = solversql.query("u AS (SELECT 1)", f"SELECT {KEYS}, array_to_string(lv, ',') AS levels, product >= t AS feasible FROM s0")


@query("least_upper_start", START)
def least_upper_start(spark, d):
    """Column expression, no kernel."""
    p = sentences(spark, d, parts=()).withColumn("levels", cost.least_upper(F.col("vols"), F.col("t")))
    return shown(p.withColumn("feasible", cost.domain_size(cost.picked(F.col("levels"), F.col("vols"))) >= F.col("t")))


query("heuristic_start_only", complete(START))(kernel("start"))
CEILING = f"""WITH {SENTENCES}, n AS (SELECT m, min(pow(2, b)) AS need FROM (SELECT DISTINCT m FROM p), range(0, 60) x(b) WHERE pow(pow(2, b), m) >= {T} GROUP BY m),
    s AS (SELECT pid, m, i, coalesce(min(level) FILTER (WHERE volume >= need), max(level)) AS l FROM p JOIN n USING (m) GROUP BY pid, m, i)
    SELECT {KEYS}, string_agg(CAST(l AS VARCHAR), ',' ORDER BY i) AS levels, product(volume::DOUBLE) >= {T} AS feasible FROM s JOIN p USING (pid, m, i) WHERE level = l GROUP BY pid"""
query("least_upper_ceiling", complete(CEILING))(kernel("start_ceiling"))


def ball_sql(delta: int, test: str = ">=") -> str:
    return complete(solversql.query(solversql.ball(delta, test), solversql.shown("s0")))


query("multistep_d1", ball_sql(1))(kernel("multistep_1"))
query("multistep_d2", ball_sql(2))(kernel("multistep_2"))
query("multistep_d3", ball_sql(3))(kernel("multistep_3"))
query("multistep_strict", ball_sql(2, ">"))(kernel("multistep_strict"))
HILL = solversql.query(DESCENT, f"SELECT {KEYS}, array_to_string(lv, ',') AS levels, cost < 1e300 AS feasible FROM sol")
query("hillclimb", complete(HILL))(kernel("hillclimb"))

#: rp: the start climbed, one level of one term at a time by the least cost, until it reaches t or all roots.
REPAIR = f"""
ar AS MATERIALIZED (SELECT pid, list(vs ORDER BY i) AS vs, list(hs ORDER BY i) AS hs, list(qs ORDER BY i) AS qs
  FROM (SELECT pid, i, list(v ORDER BY level) AS vs, list(h ORDER BY level) AS hs, list(q ORDER BY level) AS qs FROM e GROUP BY pid, i) GROUP BY pid),
g AS (SELECT pid, m, t, a, 0::BIGINT AS n, lv, product, h, q FROM s0
  UNION ALL SELECT pid, m, t, a, n + 1, list_transform(lv, lambda x, y: CASE WHEN y = b.pos THEN x + 1 ELSE x END), b.product, b.h, b.q
  FROM (SELECT pid, any_value(m) AS m, any_value(t) AS t, any_value(a) AS a, any_value(n) AS n, any_value(lv) AS lv, min({{'cost': {solversql.RATED}, 'x': -pos, 'pos': pos, 'product': product, 'h': h, 'q': q}}) AS b
    FROM (SELECT pid, m, t, a, n, lv, pos, round(product / vs[pos][lv[pos] + 1] * vs[pos][lv[pos] + 2]) AS product, h - hs[pos][lv[pos] + 1] + hs[pos][lv[pos] + 2] AS h, q - qs[pos][lv[pos] + 1] + qs[pos][lv[pos] + 2] AS q
      FROM (SELECT *, unnest(range(1, m + 1)) AS pos FROM g WHERE product < t) g JOIN ar USING (pid) WHERE lv[pos] + 1 < len(vs[pos])) GROUP BY pid)),
sol AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY pid ORDER BY n DESC) AS k FROM g) WHERE k = 1)"""


@query("least_upper_repair", complete(solversql.query(REPAIR, f"SELECT {KEYS}, array_to_string(lv, ',') AS levels, product >= t AS feasible FROM sol", 10_000_000)))
def least_upper_repair(spark, d):
    """Starts that a short tree keeps below t, climbed until they reach it."""
    return search.solve(sentences(spark, d, 10_000_000, parts=(), packed=True), "start_repaired").select("doc_id", "seg_no", cost.as_text(F.col("levels")).alias("levels"), "feasible", "exact")


@query("min_cost_corpus")
def min_cost_corpus(spark, d):
    """Least cost under word frequencies: entropies of the corpus in place of log2 of volumes; a test holds it against all combinations."""
    return search.solve(sentences(spark, d, parts=("ents",), packed=True), "min_cost_dominance", ents="ents").select("doc_id", "seg_no", cost.as_text(F.col("levels")).alias("levels"), "feasible", "exact")


@query(
    "candidate_counts",
    """WITH o AS (SELECT count(*) AS m FROM lineitem GROUP BY l_orderkey), n AS (SELECT m, count(*) AS texts FROM o GROUP BY m),
    g AS (SELECT m, texts, d, j, CASE j WHEN 1 THEN m WHEN 2 THEN m * (m - 1) // 2 ELSE m * (m - 1) * (m - 2) // 6 END AS fm, CASE j WHEN 1 THEN d WHEN 2 THEN d * (d - 1) // 2 ELSE 1 END AS fd
      FROM n, range(1, 4) b(d), range(1, 4) c(j) WHERE j <= d AND d <= m)
    SELECT CAST(m AS INT) AS m, CAST(d AS INT) AS delta, texts, CAST(sum(pow(2, j)::BIGINT * fm) AS BIGINT) AS formula, CAST(sum(pow(2, j)::BIGINT * fm * fd) AS BIGINT) AS enumerated FROM g GROUP BY m, d, texts""",
)
def candidate_counts(spark, d):
    """Orders as texts, a term for each line: candidates around a start of as many terms, and the texts that have them."""
    sizes = table(spark, d, "lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).cast("int").alias("m")).groupBy("m").agg(F.count(F.lit(1)).alias("texts"))
    near = sizes.select("m", F.explode(F.sequence(F.lit(1), F.least(F.lit(3), F.col("m")))).alias("delta"), "texts")
    counted = lambda f: F.udf(f, "bigint")("m", "delta")
    return near.select("m", "delta", "texts", counted(kernels.candidates_formula).alias("formula"), counted(kernels.candidates_enumerated).alias("enumerated"))
