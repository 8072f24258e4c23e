"""Queries: baselines and the experiment workloads."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from obscura.catalog import table
from obscura.functions import cost
from obscura.operators import baselines, lexicon, measures, search, texts, trees
from obscura.queries import solversql
from obscura.queries.detecting import REPORT, docs, records, reports, sentences
from obscura.queries.lexical import PRODUCT, SAMPLE, sense
from obscura.queries.lexsql import COST, PATHS, TERMS, at
from obscura.queries.measuring import SIMS
from obscura.queries.searching import T
from obscura.queries.solversql import CHOSEN, DESCENT, KEYS, LEAST_COST_TIGHT, LEAST_DOMAIN, SENTENCES, TABLES
from obscura.registry import ORACLES, query
from obscura.sources.sinks import settled

# -- baselines ------------------------------------------------------------------

HELD = f"WITH {TERMS}, k AS (SELECT DISTINCT doc_id, seg_no, word, true AS hit FROM term)"


def worded(spark, d) -> DataFrame:
    """Words and sensitive terms of every segment that has any."""
    terms = texts.content_terms(texts.tokens(texts.segments(docs(spark, d))), lexicon.vocabulary(docs(spark, d)))
    held = terms.groupBy("doc_id", "seg_no").agg(F.collect_set("word").alias("terms"))
    return texts.segments(docs(spark, d)).select("doc_id", "seg_no", lexicon.words_of(F.col("segment")).alias("words")).join(held, ["doc_id", "seg_no"])


@query("suppress_text", f"{HELD} SELECT doc_id, seg_no, string_agg(CASE WHEN hit THEN '—' ELSE word END, ' ' ORDER BY pos) AS text FROM tk LEFT JOIN k USING (doc_id, seg_no, word) GROUP BY ALL HAVING bool_or(coalesce(hit, false))")
def suppress_text(spark, d):
    return worded(spark, d).select("doc_id", "seg_no", baselines.suppress(F.col("words"), F.col("terms")).alias("text"))


@query("remove_text", f"{HELD} SELECT doc_id, seg_no, coalesce(string_agg(CASE WHEN hit THEN NULL ELSE word END, ' ' ORDER BY pos), '') AS text FROM tk LEFT JOIN k USING (doc_id, seg_no, word) GROUP BY ALL HAVING bool_or(coalesce(hit, false))")
def remove_text(spark, d):
    return worded(spark, d).select("doc_id", "seg_no", baselines.remove(F.col("words"), F.col("terms")).alias("text"))


@query(
    "swap_sibling",
    f"WITH {PRODUCT} SELECT child, parent, coalesce(lead(child) OVER w, first(child) OVER (PARTITION BY parent ORDER BY child ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)) AS swap FROM e WINDOW w AS (PARTITION BY parent ORDER BY child)",
)
def swap_sibling(spark, d):
    return baselines.siblings(trees.product_edges(table(spark, d, "part")))


@query("root_all", f"WITH {SENTENCES}, r AS (SELECT pid, i, max(volume) AS v FROM p GROUP BY pid, i) SELECT {KEYS}, round(sum(log2(v)), 6) AS bits FROM r GROUP BY pid")
def root_all(spark, d):
    """Everything climbed to the root: the entropy of the text in bits."""
    top = cost.total_units(F.transform("vols", lambda v: F.element_at(v, -1)))
    return sentences(spark, d, parts=()).select("doc_id", "seg_no", F.round(top / cost.UNIT, 6).alias("bits"))


K = 12


@query(
    "unlink_greedy",
    f"""WITH {REPORT}, p AS (SELECT DISTINCT o_orderkey, nation, segment FROM rep), ns AS (SELECT nation, segment, count(*) AS n FROM rec GROUP BY ALL), n1 AS (SELECT nation, count(*) AS n FROM rec GROUP BY ALL),
    s1 AS (SELECT segment, count(*) AS n FROM rec GROUP BY ALL), a AS (SELECT count(*) AS n FROM rec)
    SELECT o_orderkey, CASE WHEN ns.n >= {K} THEN 'nation,segment' WHEN s1.n >= n1.n THEN CASE WHEN s1.n >= {K} THEN 'segment' ELSE '' END ELSE CASE WHEN n1.n >= {K} THEN 'nation' ELSE '' END END AS kept,
      CASE WHEN ns.n >= {K} THEN ns.n WHEN greatest(s1.n, n1.n) >= {K} THEN greatest(s1.n, n1.n) ELSE a.n END AS links
    FROM p JOIN ns USING (nation, segment) JOIN n1 USING (nation) JOIN s1 USING (segment), a""",
)
def unlink_greedy(spark, d):
    """Nation and segment of each report, dropped until twelve customers fit."""
    out = baselines.unlink(reports(spark, d).select("o_orderkey", "nation", "segment"), records(spark, d), ["nation", "segment"], K)
    return out.select("o_orderkey", "kept", "links")


@query(
    "k_anonymous_full_domain",
    f"""WITH {REPORT}, l AS (SELECT * FROM (VALUES (0), (1), (2)) a(x), (VALUES (0), (1)) b(y)),
    g AS (SELECT x, y, CASE x WHEN 0 THEN nation WHEN 1 THEN region ELSE '*' END AS a, CASE y WHEN 0 THEN segment ELSE '*' END AS b, count(*) AS n FROM rec, l GROUP BY ALL)
    SELECT x || ',' || y AS levels, CAST(x + y AS INT) AS height, count(*) AS groups, min(n) AS smallest, min(n) >= 5 AS ok FROM g GROUP BY x, y""",
)
def k_anonymous_full_domain(spark, d):
    star = F.lit("*")
    return baselines.full_domain(records(spark, d), {"nation": [F.col("nation"), F.col("region"), star], "segment": [F.col("segment"), star]}, 5)


@query(
    "k_anonymous_least",
    f"""WITH {REPORT}, l AS (SELECT * FROM (VALUES (0), (1), (2)) a(x), (VALUES (0), (1)) b(y)),
    g AS (SELECT x, y, CASE x WHEN 0 THEN nation WHEN 1 THEN region ELSE '*' END AS a, CASE y WHEN 0 THEN segment ELSE '*' END AS b, count(*) AS n FROM rec, l GROUP BY ALL),
    h AS (SELECT x || ',' || y AS levels, CAST(x + y AS INT) AS height, count(*) AS groups, min(n) AS smallest FROM g GROUP BY x, y)
    SELECT * FROM h WHERE smallest >= 25 ORDER BY height, groups DESC, levels LIMIT 1""",
)
def k_anonymous_least(spark, d):
    """The full-domain choice of least height for k = 25; of equal ones the one with most groups."""
    star = F.lit("*")
    every = baselines.full_domain(records(spark, d), {"nation": [F.col("nation"), F.col("region"), star], "segment": [F.col("segment"), star]}, 25)
    return baselines.least_height(every)


def compared(problems, keys, methods) -> DataFrame:
    """Cost, variance, largest entropy and level-0 share of each problem by several methods."""
    out = []
    for m in methods:
        s = search.solved(problems, m, keys=keys).where("feasible")
        zero = F.size(F.filter("levels", lambda x: x == 0)) / F.col("m")
        out.append(s.select(F.lit(m).alias("method"), *dict.fromkeys([*keys, "t", "m"]), "cost", measures.entropy_variance(F.col("picked")).alias("variance"), measures.entropy_max(F.col("picked")).alias("largest"), zero.alias("zero")))
    return reduce(DataFrame.unionByName, out)


#: sol of each method.
SOLVERS = {
    "min_domain_dp": LEAST_DOMAIN,
    "start": "sol AS (SELECT pid, lv FROM s0 WHERE product >= t)",
    "multistep_1": solversql.ball(1),
    "multistep_2": solversql.ball(2),
    "multistep_3": solversql.ball(3),
    "hillclimb": DESCENT.replace("WHERE k = 1)", "WHERE k = 1 AND cost < 1e300)"),
    "min_cost_dominance": LEAST_COST_TIGHT,
}
#: res: measures of the solved texts.
RESULTS = f"""{CHOSEN},
res AS (SELECT pid, any_value(e.m) AS m, any_value(t) AS t, any_value(a) AS a, sum(h)::BIGINT AS h, sum(q)::BIGINT AS q, product(v) AS product, var_pop(log2(v)) AS variance, max(log2(v)) AS largest, avg(CASE WHEN e.level = 0 THEN 1.0 ELSE 0 END) AS zero
  FROM ch JOIN e USING (pid, i) WHERE e.level = ch.level GROUP BY pid),
fin AS (SELECT *, {solversql.RATED} AS cost FROM res)"""


@query(
    "compare_methods",
    " UNION ALL ".join(
        "SELECT * FROM (" + solversql.query(f"{SOLVERS[m]},{RESULTS}", f"SELECT '{m}' AS method, count(*) AS texts, round(avg(cost), 6) AS cost FROM fin") + ")" for m in ("min_domain_dp", "multistep_2", "hillclimb", "min_cost_dominance")
    ),
)
def compare_methods(spark, d):
    """The least domain scored by the cost, beside the heuristics and the least cost, over all sentences."""
    p = settled(sentences(spark, d, parts=(), packed=True).select("doc_id", "seg_no", "m", "vols", "t", "alpha"), "sentences")
    x = compared(p, ("doc_id", "seg_no"), ("min_domain_dp", "multistep_2", "hillclimb", "min_cost_dominance"))
    return x.groupBy("method").agg(F.count(F.lit(1)).alias("texts"), F.round(F.avg("cost"), 6).alias("cost"))


def row_problems(rows: DataFrame, key: str, columns: dict[str, list]) -> DataFrame:
    """Rows as texts: each column is a term, its path the given generalisations; volumes are distinct values below."""
    out = rows
    for name, steps in columns.items():
        for i in range(1, len(steps)):
            vol = rows.select(steps[0].alias("leaf"), steps[i].alias(f"{name}{i}")).groupBy(f"{name}{i}").agg(F.countDistinct("leaf").alias(f"v_{name}{i}"))
            out = out.withColumn(f"{name}{i}", steps[i]).join(F.broadcast(vol), f"{name}{i}")  # one row for each node above the leaves
    vols = F.array(*(F.array(F.lit(1).cast("bigint"), *(F.col(f"v_{n}{i}") for i in range(1, len(s)))) for n, s in columns.items()))
    return out.select(key, F.lit(len(columns)).alias("m"), vols.alias("vols"))


def two_terms(paths: str, key: str, t: int) -> str:
    """SQL: least cost over two terms given as x(key, a0.., b0..) volume lists va, vb."""
    return at(
        f"""{paths}, z AS (SELECT {key}, i - 1 AS l1, j - 1 AS l2, va[i]::DOUBLE * vb[j] AS product, log2(va[i]::DOUBLE) + log2(vb[j]::DOUBLE) AS h, pow(log2(va[i]::DOUBLE) - log2(@t) / 2, 2) + pow(log2(vb[j]::DOUBLE) - log2(@t) / 2, 2) AS q, 2 AS m
      FROM (SELECT *, unnest(range(1, len(vb) + 1)) AS j FROM (SELECT *, unnest(range(1, len(va) + 1)) AS i FROM x))),
    y AS (SELECT *, row_number() OVER (PARTITION BY {key} ORDER BY {COST}, l1, l2) AS k FROM z WHERE product >= @t)
    SELECT {key}, l1 || ',' || l2 AS levels, product AS domain FROM y WHERE k = 1""",
        t,
    )


CUSTOMER_SQL = two_terms(
    f"""WITH {REPORT}, nr AS (SELECT region, count(DISTINCT nation) AS v FROM rec GROUP BY 1), x AS (SELECT rec_id, [1, nr.v, (SELECT count(DISTINCT nation) FROM rec)] AS va, [1, (SELECT count(DISTINCT segment) FROM rec)] AS vb FROM rec JOIN nr USING (region))""",
    "rec_id",
    8,
)


@query("generalise_customers", CUSTOMER_SQL)
def generalise_customers(spark, d):
    """Nation and segment of each customer, generalised with t = k = 8."""
    return row_solutions(spark, d, "customer", 8).select("rec_id", cost.as_text(F.col("levels")).alias("levels"), "domain")


PART_SQL = two_terms(
    """WITH a AS (SELECT split_part(p_name, ' ', -1) AS noun, count(DISTINCT p_name) AS v FROM part GROUP BY 1), b AS (SELECT (p_size - 1) // 5 AS band, count(DISTINCT p_size) AS v FROM part GROUP BY 1),
    b2 AS (SELECT (p_size - 1) // 25 AS wide, count(DISTINCT p_size) AS v FROM part GROUP BY 1),
    x AS (SELECT p_partkey, [1, a.v, (SELECT count(DISTINCT p_name) FROM part)] AS va, [1, b.v, b2.v, (SELECT count(DISTINCT p_size) FROM part)] AS vb
      FROM part JOIN a ON noun = split_part(p_name, ' ', -1) JOIN b ON band = (p_size - 1) // 5 JOIN b2 ON wide = (p_size - 1) // 25)""",
    "p_partkey",
    20,
)


@query("generalise_parts", PART_SQL)
def generalise_parts(spark, d):
    """Name and size of each part, generalised with t = k = 20."""
    return row_solutions(spark, d, "part", 20).select("p_partkey", cost.as_text(F.col("levels")).alias("levels"), "domain")


#: Threshold of a document: 64 if a label calls it toxic, 16 if it is labelled at all, else 8.
DOC_T = "CASE WHEN max(toxic) = 1 THEN 64 WHEN count(l.doc_id) > 0 THEN 16 ELSE 8 END"


def document_problems(spark, d, unit: str = "sentence", parts: tuple[str, ...] = ()) -> DataFrame:
    labels = table(spark, d, "labels").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    p = texts.lexical_problems(docs(spark, d), unit, parts=parts, packed=True).join(labels, "doc_id", "left")
    return search.with_target(p, F.when(F.col("toxic") == 1, 64).when(F.col("toxic").isNotNull(), 16).otherwise(8))


def by_document(solver: str, select: str, unit: str = r"[.\n]+") -> str:
    """Twin over units of documents, each with its document's threshold."""
    problems = SENTENCES.replace(r"'[.\n]+'", f"'{unit}'")
    return f"""WITH RECURSIVE {problems}, tt AS (SELECT d.doc_id, {DOC_T} AS t FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id GROUP BY d.doc_id),
    pp AS MATERIALIZED (SELECT pid, any_value(m) AS m, any_value(tt.t)::BIGINT AS t, 0.5::DOUBLE AS a FROM p JOIN tt ON tt.doc_id = pid // {solversql.SEG} GROUP BY pid),{TABLES},{solver} {select}"""


@query(
    "sanitize_documents",
    by_document(
        f"{SOLVERS['hillclimb']}{SIMS}, {RESULTS.replace(CHOSEN + ',', '')}",
        f"""SELECT pp.pid // {solversql.SEG} AS doc_id, any_value(pp.t) AS t, count(*) AS sentences, count(fin.pid) AS protected, round(avg(fin.cost), 6) AS cost, round(avg(dot / whole), 6) AS cosine
      FROM pp LEFT JOIN fin USING (pid) LEFT JOIN sims USING (pid) GROUP BY ALL""",
    ),
)
def sanitize_documents(spark, d):
    """Documents sentence by sentence by the descent, with a threshold that the labels set: sentences that reach it, their mean cost and likeness."""
    p = document_problems(spark, d, parts=("terms",))
    x = search.solved(p, "hillclimb", more=("terms",))
    near = measures.likeness(measures.word_counts(docs(spark, d)), x.where("feasible")).select("doc_id", "seg_no", "original")
    both = x.join(near, ["doc_id", "seg_no"], "left")
    ok = lambda c: F.round(F.avg(F.when(F.col("feasible"), F.col(c))), 6)
    return both.groupBy("doc_id").agg(
        F.max("t").alias("t"), F.count(F.lit(1)).alias("sentences"), F.count(F.when(F.col("feasible"), 1)).alias("protected"), ok("cost").alias("cost"), ok("original").alias("cosine")
    )


# -- an external table ----------------------------------------------------------

LINKS = 8


def external_paths(spark, d) -> DataFrame:
    """(term, nodes, vols): the trees of the attributes of the external table, over their distinct values."""
    rec = records(spark, d)
    nations = trees.edges(rec, [F.col("nation"), F.col("region"), F.lit("any nation")])
    segments = trees.edges(rec, [F.col("segment"), F.lit("any segment")])
    return trees.paths(trees.closure(nations.unionByName(segments)))


def against_records(spark, d, k: int = LINKS) -> DataFrame:
    """Reports solved by the descent with t = k over the words that they share with some record."""
    terms = reports(spark, d).select("o_orderkey", F.posexplode(F.array("nation", "segment", "priority", "month")).alias("pos", "term"))
    shared = terms.join(F.broadcast(external_paths(spark, d)), "term")  # one row for each value of an attribute
    item = F.struct("pos", "term", "nodes", "vols")
    rows = shared.groupBy("o_orderkey").agg(F.sort_array(F.collect_list(item)).alias("x"))
    part = lambda c: F.transform("x", lambda y: y[c]).alias(c)
    p = search.with_target(rows.select("o_orderkey", F.size("x").alias("m"), part("term"), part("nodes"), part("vols")), k)
    return search.measured(p, search.solve(p, "hillclimb", keys=("o_orderkey",)), keys=("o_orderkey",))


def linked(spark, d, k: int = LINKS) -> DataFrame:
    """The same, with the records that hold all words of the report, before and after."""
    rec = records(spark, d)
    own = rec.groupBy("nation", "segment").agg(F.count(F.lit(1)).alias("exact_links"))
    above = lambda *c: F.explode(F.array(*c))
    spread = rec.select(above("nation", "region", F.lit("any nation")).alias("x"), "segment").select("x", above("segment", F.lit("any segment")).alias("y"))
    wide = spread.groupBy("x", "y").agg(F.count(F.lit(1)).alias("links"))  # records below each pair of nodes
    chosen = against_records(spark, d, k).withColumn("to", texts.chosen_nodes(F.col("levels"), F.col("nodes")))
    named = chosen.select("*", F.col("term")[0].alias("nation"), F.col("term")[1].alias("segment"), F.col("to")[0].alias("x"), F.col("to")[1].alias("y"))
    return named.join(F.broadcast(own), ["nation", "segment"]).join(F.broadcast(wide), ["x", "y"])


RECORD_SQL = f"""WITH RECURSIVE {REPORT}, nr AS (SELECT region, count(DISTINCT nation) AS v FROM rec GROUP BY 1), na AS (SELECT count(DISTINCT nation) AS v FROM rec), sa AS (SELECT count(DISTINCT segment) AS v FROM rec),
    home AS (SELECT DISTINCT nation, region FROM rec),
    p AS (SELECT o_orderkey AS pid, 2 AS m, 1 AS i, unnest([0, 1, 2]) AS level, unnest([1, nr.v, na.v]) AS volume FROM rep JOIN home USING (nation) JOIN nr USING (region), na
      UNION ALL SELECT o_orderkey, 2, 2, unnest([0, 1]), unnest([1, sa.v]) FROM rep, sa),
    {solversql.targets(str(LINKS), "0.5")}, {DESCENT.replace("sol AS", "best AS")},
    names AS (SELECT o_orderkey AS pid, [nation, region, 'any nation'] AS ns, [segment, 'any segment'] AS ss, nation, segment FROM rep JOIN home USING (nation)),
    k AS (SELECT nation, segment, count(*) AS n FROM rec GROUP BY ALL),
    wide AS (SELECT x, y, count(*) AS n FROM (SELECT unnest([nation, region, 'any nation']) AS x, segment FROM rec) JOIN (SELECT DISTINCT segment, unnest([segment, 'any segment']) AS y FROM rec) USING (segment) GROUP BY x, y),
    lk AS (SELECT pid, lv, product, ns[lv[1] + 1] AS x, ss[lv[2] + 1] AS y, nation, segment FROM best JOIN names USING (pid)),
    sol AS (SELECT lk.pid AS o_orderkey, lk.lv, lk.product, lk.x || '; ' || lk.y AS text, k.n AS exact_links, wide.n AS links, nation, segment FROM lk JOIN k USING (nation, segment) JOIN wide USING (x, y))"""


@query("sanitize_against_records", f"{RECORD_SQL} SELECT o_orderkey, array_to_string(lv, ',') AS levels, product AS domain, text FROM sol")
def sanitize_against_records(spark, d):
    """Reports whose words that records share are generalised over the trees of the record's attributes, t = k = 8."""
    x = against_records(spark, d)
    return x.select("o_orderkey", cost.as_text(F.col("levels")).alias("levels"), "domain", F.array_join(texts.chosen_nodes(F.col("levels"), F.col("nodes")), "; ").alias("text"))


@query("link_count", f"{RECORD_SQL} SELECT o_orderkey, exact_links, links FROM sol")
def link_count(spark, d):
    """Records that hold all words of a report, as it is written and as the descent generalised it."""
    return linked(spark, d).select("o_orderkey", "exact_links", "links")


@query("wl_linkage", f"{RECORD_SQL} SELECT array_to_string(lv, ',') AS levels, count(*) AS reports, min(exact_links) AS least_exact, min(links) AS least_links, bool_and(links >= {LINKS}) AS within FROM sol GROUP BY 1")
def wl_linkage(spark, d):
    """Links by the choice of levels: no report links to fewer than k records."""
    x = linked(spark, d).groupBy(cost.as_text(F.col("levels")).alias("levels"))
    return x.agg(F.count(F.lit(1)).alias("reports"), F.min("exact_links").alias("least_exact"), F.min("links").alias("least_links"), F.bool_and(F.col("links") >= LINKS).alias("within"))


# -- rows as texts: what an output row may come from ------------------------------


def posteriors(solved_rows: DataFrame, key: str, columns: dict[str, list]) -> DataFrame:
    """``solved_rows`` with ``rows``, the number of input rows below the generalised one.

    Input rows are counted below every combination of nodes, which the schema bounds;
    a node carries its level, so that nodes of two levels never meet.
    """
    names = list(columns)
    node = lambda i, x: F.concat(F.lit(f"{i}:"), x.cast("string"))
    spread = solved_rows
    for n, steps in columns.items():
        spread = spread.withColumn(f"at_{n}", F.explode(F.array(*(node(i, x) for i, x in enumerate(steps)))))
    at = [f"at_{n}" for n in names]
    below = spread.groupBy(*at).agg(F.count(F.lit(1)).alias("rows"))
    own = solved_rows
    for i, (n, steps) in enumerate(columns.items()):
        own = own.withColumn(f"at_{n}", F.get(F.array(*(node(j, x) for j, x in enumerate(steps))), F.get("levels", F.lit(i))))
    return own.join(below, at)


def customer_columns() -> dict[str, list]:
    return {"nation": [F.col("nation"), F.col("region"), F.lit("*")], "segment": [F.col("segment"), F.lit("*")]}


def part_columns() -> dict[str, list]:
    size = F.col("p_size")
    band = lambda n: F.floor((size - 1) / n)
    return {"name": [F.col("p_name"), F.substring_index("p_name", " ", -1), F.lit("*")], "size": [size, band(5), band(25), F.lit("*")]}


def row_solutions(spark, d, kind: str, k: int) -> DataFrame:
    """Rows of customers or parts with the levels that the least cost chooses for t = k."""
    rows, key, columns = (records(spark, d), "rec_id", customer_columns()) if kind == "customer" else (table(spark, d, "part"), "p_partkey", part_columns())
    p = search.with_target(row_problems(rows, key, columns), k)
    x = search.measured(p, search.solve(p, "min_cost_dominance", keys=(key,)), keys=(key,)).where("feasible")
    return posteriors(rows.join(x.select(key, "levels", "domain"), key), key, columns)


CUSTOMER_ROWS = f"""SELECT c.*, CASE split_part(levels, ',', 1) WHEN '0' THEN '0:' || nation WHEN '1' THEN '1:' || region ELSE '2:*' END AS x, CASE split_part(levels, ',', 2) WHEN '0' THEN '0:' || segment ELSE '1:*' END AS y FROM ({CUSTOMER_SQL}) c JOIN (WITH {REPORT} SELECT * FROM rec) r USING (rec_id)"""
CUSTOMER_POSTERIOR = f"""WITH o AS ({CUSTOMER_ROWS}), b AS (SELECT unnest(['0:' || nation, '1:' || region, '2:*']) AS x, segment FROM (WITH {REPORT} SELECT * FROM rec)),
    g AS (SELECT x, y, count(*) AS rows FROM (SELECT x, unnest(['0:' || segment, '1:*']) AS y FROM b) GROUP BY x, y), z AS (SELECT o.*, g.rows FROM o JOIN g USING (x, y))"""
PART_POSTERIOR = f"""WITH c AS ({PART_SQL}), n AS (SELECT p_partkey, ['0:' || p_name, '1:' || split_part(p_name, ' ', -1), '2:*'] AS xs, ['0:' || p_size, '1:' || ((p_size - 1) // 5), '2:' || ((p_size - 1) // 25), '3:*'] AS ys FROM part),
    g AS (SELECT x, y, count(*) AS rows FROM (SELECT x, unnest(ys) AS y FROM (SELECT unnest(xs) AS x, ys FROM n)) GROUP BY x, y),
    z AS (SELECT c.*, g.rows FROM (SELECT c.*, xs[CAST(split_part(levels, ',', 1) AS INT) + 1] AS x, ys[CAST(split_part(levels, ',', 2) AS INT) + 1] AS y FROM c JOIN n USING (p_partkey)) c JOIN g USING (x, y))"""


@query("posterior_check", f"{CUSTOMER_POSTERIOR} SELECT rec_id, rows, round(1.0 / rows, 9) AS posterior, rows >= 8 AS within FROM z")
def posterior_check(spark, d):
    """Chance of a customer's row given the generalised row: one over the rows below it, against 1/k for k = 8."""
    return row_solutions(spark, d, "customer", 8).select("rec_id", "rows", F.round(1 / F.col("rows"), 9).alias("posterior"), (F.col("rows") >= 8).alias("within"))


@query("posterior_check_parts", f"{PART_POSTERIOR} SELECT p_partkey, rows, round(1.0 / rows, 9) AS posterior, rows >= 20 AS within FROM z")
def posterior_check_parts(spark, d):
    """The same for parts, k = 20: the domain counts names and sizes that may never stand together, so some rows fall short."""
    return row_solutions(spark, d, "part", 20).select("p_partkey", "rows", F.round(1 / F.col("rows"), 9).alias("posterior"), (F.col("rows") >= 20).alias("within"))


def anonymity_sql(kind: str, posterior: str, k: int) -> str:
    return f"SELECT * FROM ({posterior} SELECT '{kind}' AS kind, levels, count(*) AS n, min(domain) AS domain, min(rows) AS least_rows, round(max(1.0 / rows), 9) AS worst, bool_and(rows >= {k}) AS within FROM z GROUP BY levels)"


@query("wl_k_anonymity", anonymity_sql("customer", CUSTOMER_POSTERIOR, 8) + " UNION ALL " + anonymity_sql("part", PART_POSTERIOR, 20))
def wl_k_anonymity(spark, d):
    """By the choice of levels: the product of the domains, the rows that are really there, and the worst posterior."""
    out = []
    for kind, k in (("customer", 8), ("part", 20)):
        x = row_solutions(spark, d, kind, k).groupBy(cost.as_text(F.col("levels")).alias("levels"))
        one = x.agg(F.count(F.lit(1)).alias("n"), F.min("domain").alias("domain"), F.min("rows").alias("least_rows"), F.round(F.max(1 / F.col("rows")), 9).alias("worst"), F.bool_and(F.col("rows") >= k).alias("within"))
        out.append(one.withColumn("kind", F.lit(kind)))
    return out[0].unionByName(out[1])


# -- workloads ------------------------------------------------------------------

SIZES, TARGETS = (10, 20, 30, 40, 50), (1024, 2048, 4096, 8192, 16384)
WL = ("size", "t")


def grid(spark, d, sizes=SIZES, targets=TARGETS, alpha: float = 0.5) -> DataFrame:
    """Problems over prefixes of the fifty-word sample, for each threshold."""
    s = settled(sense(spark, d), "senses")
    chosen = s.where("lang = 'en' and length(word) >= 5").orderBy(F.md5("word"), "word").limit(50).select("word")
    steps = s.join(F.broadcast(chosen), "word").select("word", F.posexplode(lexicon.levels(F.col("word"), F.col("lang"))).alias("k", "node"))
    near = F.broadcast(steps.select("node").distinct())  # at most 450 nodes
    below = s.select(F.explode(lexicon.levels(F.col("word"), F.col("lang"))).alias("node")).join(near, "node").groupBy("node").agg(F.count(F.lit(1)).alias("volume"))
    path = steps.join(F.broadcast(below), "node").groupBy("word").agg(F.sort_array(F.collect_list(F.struct("k", "volume"))).alias("p"))
    vols = F.concat(F.array(F.lit(1).cast("bigint")), F.transform("p", lambda p: p["volume"]))
    one = path.agg(F.sort_array(F.collect_list(F.struct(F.md5("word").alias("h"), F.col("word").alias("w"), vols.alias("v")))).alias("x"))
    cells = F.array(*(F.struct(F.lit(n).alias("size"), F.lit(t).cast("bigint").alias("t")) for n in sizes for t in targets))
    rows = one.select("x", F.explode(cells).alias("c")).select("c.size", "c.t", F.transform(F.slice("x", F.lit(1), F.col("c.size")), lambda y: y["v"]).alias("vols"))
    return rows.select("size", "t", F.size("vols").alias("m"), "vols", F.lit(float(alpha)).alias("alpha")).repartition(len(sizes) * len(targets), "size", "t")


def grid_sql(solver: str, select: str, sizes=SIZES, targets=TARGETS, alpha: float = 0.5) -> str:
    return f"""WITH RECURSIVE {WORDS}, cells AS (SELECT row_number() OVER (ORDER BY size, t) AS pid, size, t FROM (SELECT unnest({list(sizes)}) AS size), (SELECT unnest({list(targets)})::BIGINT AS t)),
    p AS MATERIALIZED (SELECT pid, size AS m, i, level, volume FROM cells JOIN smp ON i <= size JOIN path USING (word)),
    pp AS MATERIALIZED (SELECT pid, size AS m, t, {alpha}::DOUBLE AS a FROM cells),{TABLES},{solver},{RESULTS} {select}"""


def methods_sql(methods, value: str, **options) -> str:
    """Twin of ``by_method``: measures of the methods over the grid."""
    return " UNION ALL ".join(f"SELECT * FROM ({grid_sql(SOLVERS[m], f"SELECT '{m}' AS method, CAST(size AS INT) AS size, cells.t, {value} FROM fin JOIN cells USING (pid)", **options)})" for m in methods)


WORDS = f"{PATHS}, smp AS (SELECT word, row_number() OVER (ORDER BY md5(word), word) AS i FROM ({SAMPLE}))"


@query(
    "wl_min_domain",
    f"""WITH RECURSIVE {WORDS}, v AS (SELECT i, volume::BIGINT AS volume FROM smp JOIN path USING (word)), tt AS (SELECT unnest({list(TARGETS)})::BIGINT AS t),
    r AS (SELECT t, 0::BIGINT AS i, 1::BIGINT AS product FROM tt UNION SELECT r.t, v.i, r.product * v.volume FROM r JOIN v ON v.i = r.i + 1 WHERE r.product < r.t)
    SELECT CAST(s.size AS INT) AS size, tt.t, CAST(min(r.product) AS DOUBLE) AS domain FROM (SELECT unnest({list(SIZES)}) AS size) s, tt JOIN r ON r.t = tt.t WHERE r.i <= s.size AND r.product >= r.t GROUP BY s.size, tt.t""",
)
def wl_min_domain(spark, d):
    """Least domains over the grid of sizes and thresholds."""
    p = grid(spark, d)
    return search.measured(p, search.solve(p, "min_domain_dp", keys=WL), keys=WL).select("size", "t", "domain")


@query("wl_min_domain_dfs", f"SELECT size, t, domain, true AS exact FROM ({ORACLES['wl_min_domain']})")
def wl_min_domain_dfs(spark, d):
    """The same optimum by depth-first search, complete in every cell."""
    p = grid(spark, d)
    return search.measured(p, search.solve(p, "min_domain_dfs", keys=WL), keys=WL).select("size", "t", "domain", "exact")


@query("wl_brute", grid_sql(LEAST_DOMAIN, "SELECT CAST(size AS INT) AS size, cells.t, product AS domain, true AS exact FROM fin JOIN cells USING (pid)", (4, 7, 10), (4096,)))
def wl_brute(spark, d):
    """The exhaustive baseline up to ten words: all combinations, in blocks."""
    p = grid(spark, d, (4, 7, 10), (4096,))
    return search.measured(p, search.solve(p, "min_domain_brute", keys=WL), keys=WL).select("size", "t", "domain", "exact")


#: Nodes after which a search of a cell is given up in ``wl_nodes``.
NODES = 2_000_000


@query("wl_nodes")
def wl_nodes(spark, d):
    """What each exact search visits in each cell, given up after ``NODES`` nodes: all combinations, both depth-first searches, products, dominance."""
    p = grid(spark, d)
    out = []
    for method, options in (
        ("min_domain_brute", {"max_nodes": NODES}), ("min_domain_dfs", {"max_nodes": NODES}), ("min_domain_dp", {}), ("min_cost_dfs", {"max_nodes": NODES}),
        ("min_cost_dfs", {"max_nodes": NODES, "prune": "full"}), ("min_cost_dominance", {}),
    ):
        name = method + ("_full" if options.get("prune") else "")
        out.append(search.solve(p, method, keys=WL, **options).select(F.lit(name).alias("method"), "size", "t", "visited", "exact"))
    return reduce(DataFrame.unionByName, out)


def by_method(spark, d, methods, **options) -> DataFrame:
    return compared(grid(spark, d, **options), WL, methods)


THREE = (1024, 4096, 16384)
HEURISTICS = ("start", "multistep_1", "multistep_2", "multistep_3", "hillclimb")
QUALITY = (*HEURISTICS, "min_cost_dominance")
EVEN = ("min_domain_dp", "multistep_3", "hillclimb", "min_cost_dominance")


@query("wl_min_cost", grid_sql(LEAST_COST_TIGHT, "SELECT CAST(size AS INT) AS size, cells.t, round(cost, 6) AS cost, true AS exact FROM fin JOIN cells USING (pid)"))
def wl_min_cost(spark, d):
    p = grid(spark, d)
    x = search.measured(p, search.solve(p, "min_cost_dominance", keys=WL), keys=WL)
    return x.select("size", "t", F.round("cost", 6).alias("cost"), "exact")


@query("wl_min_cost_dfs", grid_sql(LEAST_COST_TIGHT, "SELECT CAST(size AS INT) AS size, cells.t, round(cost, 6) AS cost, true AS exact FROM fin JOIN cells USING (pid)", (6, 8, 10)))
def wl_min_cost_dfs(spark, d):
    """The depth-first search for the least cost where it ends; ``wl_nodes`` shows what it visits on larger texts."""
    p = grid(spark, d, (6, 8, 10))
    x = search.measured(p, search.solve(p, "min_cost_dfs", keys=WL), keys=WL)
    return x.select("size", "t", F.round("cost", 6).alias("cost"), "exact")


@query("wl_heuristic_delta", methods_sql(HEURISTICS, "round(cost, 6) AS cost", targets=(4096,)))
def wl_heuristic_delta(spark, d):
    return by_method(spark, d, HEURISTICS, targets=(4096,)).select("method", "size", "t", F.round("cost", 6).alias("cost"))


@query("wl_delta_three", methods_sql(("multistep_3",), "round(cost, 6) AS cost, round(zero, 6) AS zero", targets=THREE))
def wl_delta_three(spark, d):
    return by_method(spark, d, ("multistep_3",), targets=THREE).select("method", "size", "t", F.round("cost", 6).alias("cost"), F.round("zero", 6).alias("zero"))


@query("wl_cost_quality", methods_sql(QUALITY, "round(cost, 6) AS cost", targets=THREE))
def wl_cost_quality(spark, d):
    """Cost of every method beside the optimum, for three thresholds."""
    return by_method(spark, d, QUALITY, targets=THREE).select("method", "size", "t", F.round("cost", 6).alias("cost"))


@query("wl_p1_vs_p2_cost", methods_sql(EVEN, "round(cost, 6) AS cost, round(zero, 6) AS zero", targets=(4096, 16384)))
def wl_p1_vs_p2_cost(spark, d):
    """The least domain scored by the cost, beside three steps, the descent and the optimum."""
    return by_method(spark, d, EVEN, targets=(4096, 16384)).select("method", "size", "t", F.round("cost", 6).alias("cost"), F.round("zero", 6).alias("zero"))


@query("wl_entropy_variance", methods_sql(EVEN, "round(variance, 6) + 0.0 AS variance", targets=(1024, 16384)))
def wl_entropy_variance(spark, d):
    return by_method(spark, d, EVEN, targets=(1024, 16384)).select("method", "size", "t", (F.round("variance", 6) + 0.0).alias("variance"))


@query("wl_entropy_max", methods_sql(EVEN, "round(largest, 6) AS largest", targets=(1024, 16384)))
def wl_entropy_max(spark, d):
    return by_method(spark, d, EVEN, targets=(1024, 16384)).select("method", "size", "t", F.round("largest", 6).alias("largest"))


ALPHAS = (0.25, 0.5, 0.75)


@query(
    "wl_alpha",
    " UNION ALL ".join(f"SELECT {a}::DOUBLE AS alpha, * FROM ({methods_sql(('multistep_3', 'hillclimb', 'min_cost_dominance'), 'round(cost, 6) AS cost, round(variance, 6) + 0.0 AS variance', targets=(4096,), alpha=a)})" for a in ALPHAS),
)
def wl_alpha(spark, d):
    runs = [by_method(spark, d, ("multistep_3", "hillclimb", "min_cost_dominance"), targets=(4096,), alpha=a).withColumn("alpha", F.lit(a)) for a in ALPHAS]
    x = reduce(DataFrame.unionByName, runs)
    return x.select("alpha", "method", "size", "t", F.round("cost", 6).alias("cost"), (F.round("variance", 6) + 0.0).alias("variance"))


UTILITY_T = (64, 1024, 4096, 16384)


@query(
    "wl_utility",
    " UNION ALL ".join(f"SELECT * FROM ({solversql.query(LEAST_COST_TIGHT + SIMS, f'SELECT {t}::BIGINT AS t, count(*) AS texts, round(avg(dot / whole), 6) AS cosine FROM sims', t)})" for t in UTILITY_T),
)
def wl_utility(spark, d):
    """Mean likeness of original and sanitised sentences by the least cost, for growing thresholds."""
    counts = settled(measures.word_counts(docs(spark, d)), "counts")
    p, out = settled(texts.lexical_problems(docs(spark, d), parts=("terms",), packed=True).select("doc_id", "seg_no", "m", "terms", "vols"), "sentences"), []
    for t in UTILITY_T:
        x = measures.likeness(counts, search.solved(search.with_target(p, t), "min_cost_dominance", more=("terms",)).where("feasible"))
        out.append(x.agg(F.count(F.lit(1)).alias("texts"), F.round(F.avg("original"), 6).alias("cosine")).select(F.lit(t).cast("bigint").alias("t"), "texts", "cosine"))
    return reduce(DataFrame.unionByName, out)


UNITS = {"sentence": r"[.\n]+", "paragraph": r"\n+"}


@query(
    "wl_documents",
    " UNION ALL ".join(
        f"SELECT '{u}' AS unit, * FROM ("
        + by_document(
            f"{SOLVERS['hillclimb']},{RESULTS}",
            "SELECT pp.t, count(*) AS texts, count(fin.pid) AS protected, round(avg(fin.cost), 6) AS cost, round(avg(variance), 6) AS variance FROM pp LEFT JOIN fin USING (pid) GROUP BY pp.t",
            cut,
        )
        + ")"
        for u, cut in UNITS.items()
    ),
)
def wl_documents(spark, d):
    """Sentences and paragraphs with thresholds set by the labels: what the descent protects, at which cost, by threshold."""
    out = []
    for unit in UNITS:
        p = document_problems(spark, d, unit)
        x = search.solved(p, "hillclimb")
        ok = lambda c: F.round(F.avg(F.when(F.col("feasible"), c)), 6)
        one = x.groupBy("t").agg(F.count(F.lit(1)).alias("texts"), F.count(F.when(F.col("feasible"), 1)).alias("protected"), ok(F.col("cost")).alias("cost"), ok(measures.entropy_variance(F.col("picked"))).alias("variance"))
        out.append(one.withColumn("unit", F.lit(unit)))
    return out[0].unionByName(out[1])
