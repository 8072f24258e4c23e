"""Queries: costs, entropies, utility and privacy measures of solved sentences."""

from __future__ import annotations

from pyspark.sql import functions as F

from obscura.catalog import table
from obscura.functions import cost
from obscura.operators import measures, search
from obscura.queries import solversql
from obscura.queries.detecting import REPORT, docs, records, sentences
from obscura.queries.searching import T
from obscura.queries.solversql import CHOSEN, DESCENT, KEYS, LEAST_COST, LEAST_DOMAIN, SEG
from obscura.registry import query
from obscura.sources.sinks import settled


def solved(spark, d, method="min_cost_dominance", t=T, alpha=0.5, more: tuple[str, ...] = ()):
    return search.solved(sentences(spark, d, t, alpha, more, packed=True), method, more=more).where("feasible")


def of_best(select: str, more: str = "", t: int = T) -> str:
    """Twin over ``sol``, the least-cost choice of each sentence that has one."""
    return solversql.query(LEAST_COST + more, select, t)


@query("domain_size", of_best(f"SELECT {KEYS}, product AS domain FROM sol"))
def domain_size(spark, d):
    return solved(spark, d).select("doc_id", "seg_no", "domain")


@query("is_plausible", solversql.query("u AS (SELECT 1)", f"SELECT {KEYS}, product >= t AS plausible FROM s0"))
def is_plausible(spark, d):
    p = sentences(spark, d, parts=()).withColumn("levels", cost.least_upper(F.col("vols"), F.col("t")))
    return p.select("doc_id", "seg_no", (cost.domain_size(cost.picked(F.col("levels"), F.col("vols"))) >= F.col("t")).alias("plausible"))


@query("global_prob", of_best(f"SELECT {KEYS}, round(1 / product, 12) AS p FROM sol"))
def global_prob(spark, d):
    """Chance of each text of the domain: the product of the chances of its terms."""
    one = F.aggregate("picked", F.lit(1.0), lambda a, v: a * (1.0 / v))
    return solved(spark, d).select("doc_id", "seg_no", F.round(one, 12).alias("p"))


@query("text_entropy", of_best(f"SELECT {KEYS}, round(log2(product), 6) AS bits FROM sol"))
def text_entropy(spark, d):
    return solved(spark, d).select("doc_id", "seg_no", F.round("h_total", 6).alias("bits"))


@query("text_entropy_explicit", of_best(f"SELECT {KEYS}, round(log2(product), 6) AS bits FROM sol WHERE product <= 4096"))
def text_entropy_explicit(spark, d):
    """The sum over every member of the domain, of at most 4096 texts."""
    small_ = solved(spark, d).where("domain <= 4096")
    p = 1 / F.col("domain")
    member = small_.select("doc_id", "seg_no", "domain", F.explode(F.sequence(F.lit(1), F.col("domain").cast("int"))).alias("x"))
    return member.groupBy("doc_id", "seg_no").agg(F.round(F.sum(-p * F.log2(p)), 6).alias("bits"))


WIDE = "a / (m * m) * pow(h / 1e12 - log2(t), 2)"


@query("cost_terms", of_best(f"SELECT {KEYS}, round({WIDE}, 6) + 0.0 AS cost_global, round(q / 1e12, 6) + 0.0 AS cost_local, round(cost, 6) + 0.0 AS cost FROM sol"))
def cost_terms(spark, d):
    r = lambda c: (F.round(c, 6) + 0.0).alias(c)
    return solved(spark, d).select("doc_id", "seg_no", r("cost_global"), r("cost_local"), r("cost"))


@query("cost_scale_check", of_best(f"SELECT CAST(m AS INT) AS m, count(*) AS texts, round(avg({WIDE} / a), 6) AS wide, round(avg(q / 1e12 / (1 - a)), 6) AS near FROM sol GROUP BY m"))
def cost_scale_check(spark, d):
    """The two cost terms, before alpha weighs them, lie on one scale at every size."""
    s = solved(spark, d)
    wide, near = F.col("cost_global") / F.col("alpha"), F.col("cost_local") / (1 - F.col("alpha"))
    return s.groupBy("m").agg(F.count(F.lit(1)).alias("texts"), F.round(F.avg(wide), 6).alias("wide"), F.round(F.avg(near), 6).alias("near"))


@query(
    "cost_gap",
    solversql.query(
        f"{LEAST_COST.replace('sol AS', 'best AS')},{DESCENT}",
        "SELECT CAST(best.m AS INT) AS m, count(*) AS texts, round(avg(sol.cost - best.cost), 6) + 0.0 AS gap, round(max(sol.cost - best.cost), 6) + 0.0 AS worst FROM sol JOIN best USING (pid) WHERE sol.cost < 1e300 GROUP BY best.m",
    ),
)
def cost_gap(spark, d):
    """How much more the descent costs than the optimum, by number of terms."""
    best = solved(spark, d, more=("vols",)).select("doc_id", "seg_no", "m", "vols", "t", "alpha", F.col("cost").alias("best"))
    both = search.solved(best, "hillclimb", more=("best",)).where("feasible").withColumn("gap", F.col("cost") - F.col("best"))
    return both.groupBy("m").agg(F.count(F.lit(1)).alias("texts"), (F.round(F.avg("gap"), 6) + 0.0).alias("gap"), (F.round(F.max("gap"), 6) + 0.0).alias("worst"))


@query("entropy_variance", of_best(f"SELECT {KEYS}, round(var_pop(log2(volume)), 6) + 0.0 AS variance FROM ch GROUP BY pid", f", {CHOSEN}"))
def entropy_variance(spark, d):
    return solved(spark, d).select("doc_id", "seg_no", (F.round(measures.entropy_variance(F.col("picked")), 6) + 0.0).alias("variance"))


@query("entropy_max", of_best(f"SELECT {KEYS}, round(max(log2(volume)), 6) AS bits FROM ch GROUP BY pid", f", {CHOSEN}"))
def entropy_max(spark, d):
    return solved(spark, d).select("doc_id", "seg_no", F.round(measures.entropy_max(F.col("picked")), 6).alias("bits"))


#: sims: weights of the words of the solved texts, and of what is left of them.
SIMS = f""", {CHOSEN},
n AS (SELECT doc_id * {SEG} + seg_no AS pid, word, count(*) AS n FROM tk GROUP BY ALL), kw AS (SELECT ch.pid, word, volume FROM ch JOIN ranked ON ranked.doc_id * {SEG} + ranked.seg_no = ch.pid AND ranked.i = ch.i),
sims AS (SELECT n.pid, sum(n.n * n.n) AS whole, sum(n.n * n.n / coalesce(volume, 1)::DOUBLE) AS dot, sum(pow(n.n / coalesce(volume, 1)::DOUBLE, 2)) AS mine, sum(CASE WHEN volume IS NULL THEN n.n * n.n ELSE 0 END) AS plain
  FROM n JOIN sol ON sol.pid = n.pid LEFT JOIN kw ON kw.pid = n.pid AND kw.word = n.word GROUP BY n.pid)"""


def likeness(spark, d):
    return measures.likeness(measures.word_counts(docs(spark, d)), solved(spark, d, more=("terms",)))


@query("utility_cosine", of_best(f"SELECT {KEYS}, round(dot / whole, 6) AS cosine FROM sims", SIMS))
def utility_cosine(spark, d):
    return likeness(spark, d).select("doc_id", "seg_no", F.round("original", 6).alias("cosine"))


@query("utility_cosine_own", of_best(f"SELECT {KEYS}, round(dot / (sqrt(whole) * sqrt(mine)), 6) AS cosine FROM sims", SIMS))
def utility_cosine_own(spark, d):
    return likeness(spark, d).select("doc_id", "seg_no", F.round("own", 6).alias("cosine"))


@query("utility_vs_suppression", of_best("SELECT count(*) AS texts, round(avg(dot / whole), 6) AS generalised, round(avg(plain / whole), 6) AS suppressed, bool_and(dot >= plain) AS ordered FROM sims", SIMS))
def utility_vs_suppression(spark, d):
    x = likeness(spark, d)
    return x.agg(
        F.count(F.lit(1)).alias("texts"), F.round(F.avg("original"), 6).alias("generalised"), F.round(F.avg("suppressed"), 6).alias("suppressed"), F.bool_and(F.col("original") >= F.col("suppressed")).alias("ordered")
    )


def share_sql(method: str, solver: str, where: str = "") -> str:
    body = solversql.query(solver, f"SELECT unnest(lv) AS l FROM sol {where}")
    return f"SELECT * FROM (WITH y AS ({body}) SELECT '{method}' AS method, count(*) AS terms, round(avg(CASE WHEN l = 0 THEN 1.0 ELSE 0 END), 6) AS unprotected FROM y)"


@query(
    "unprotected_share",
    " UNION ALL ".join((share_sql("min_domain_dp", LEAST_DOMAIN), share_sql("min_cost_dominance", LEAST_COST), share_sql("hillclimb", DESCENT, "WHERE cost < 1e300"))),
)
def unprotected_share(spark, d):
    """Terms that stay as they are: the weakness of the least domain."""
    out, p = None, settled(sentences(spark, d, parts=(), packed=True).select("doc_id", "seg_no", "m", "vols", "t", "alpha"), "sentences")
    for n in ("min_domain_dp", "min_cost_dominance", "hillclimb"):
        terms = search.solve(p, n).where("feasible").select(F.explode("levels").alias("l"))
        one = terms.agg(F.count(F.lit(1)).alias("terms"), F.round(F.avg(F.when(F.col("l") == 0, 1.0).otherwise(0.0)), 6).alias("unprotected")).select(F.lit(n).alias("method"), "terms", "unprotected")
        out = one if out is None else out.unionByName(one)
    return out


@query("mean_climb", of_best("SELECT CAST(ch.m AS INT) AS m, round(avg(level), 6) AS climbed, round(avg(level * 1.0 / top), 6) AS height FROM ch JOIN st USING (pid, i) GROUP BY ch.m", f", {CHOSEN}"))
def mean_climb(spark, d):
    x = search.solved(sentences(spark, d, parts=()), "min_cost_dominance").where("feasible").select("m", F.explode(F.zip_with("levels", "vols", lambda l, v: F.struct(l.alias("l"), (F.size(v) - 1).alias("top")))).alias("x"))
    return x.groupBy("m").agg(F.round(F.avg("x.l"), 6).alias("climbed"), F.round(F.avg(F.col("x.l") / F.col("x.top")), 6).alias("height"))


@query(
    "bound_certificate",
    solversql.query(
        f"""{DESCENT},
    short AS (SELECT DISTINCT st.pid FROM st JOIN e ON e.pid = st.pid AND e.i = st.i AND e.level = top WHERE pow(e.v, e.m) < e.t),
    jump AS (SELECT b.pid, max(log2(b.v) - log2(a.v)) AS jump FROM st JOIN e b ON b.pid = st.pid AND b.i = st.i AND b.level BETWEEN 1 AND st.l JOIN e a ON a.pid = b.pid AND a.i = b.i AND a.level = b.level - 1 GROUP BY b.pid)""",
        f"""SELECT count(*) AS texts, bool_and({solversql.RATED.replace("(m * m)", "(s0.m * s0.m)").replace("a /", "s0.a /").replace("h /", "s0.h /").replace("q /", "s0.q /").replace("log2(t)", "log2(s0.t)")} <= jump * jump + 1e-9) AS start_within,
      bool_and(sol.cost <= {solversql.RATED.replace("(m * m)", "(s0.m * s0.m)").replace("a /", "s0.a /").replace("h /", "s0.h /").replace("q /", "s0.q /").replace("log2(t)", "log2(s0.t)")} + 1e-9) AS final_within
    FROM s0 JOIN sol USING (pid) LEFT JOIN jump USING (pid) WHERE pid NOT IN (SELECT pid FROM short)""",
    ),
)
def bound_certificate(spark, d):
    """Texts without a saturated term: the start costs at most the square of the largest jump, the descent no more than the start."""
    p = sentences(spark, d, parts=()).where(cost.saturated(F.col("vols"), F.col("t")) == 0)
    first = search.solved(p, "start").select("doc_id", "seg_no", "m", "vols", "t", "alpha", F.col("cost").alias("c0"), F.col("levels").alias("first"))
    steps = F.flatten(
        F.zip_with("first", "vols", lambda l, v: F.transform(F.when(l > 0, F.sequence(F.lit(1), l)).otherwise(F.array().cast("array<int>")), lambda k: F.log2(F.get(v, k).cast("double")) - F.log2(F.get(v, k - 1).cast("double"))))
    )
    jump = F.coalesce(F.array_max(steps), F.lit(0.0))
    both = search.solved(first, "hillclimb", more=("c0", "first")).withColumn("c1", F.col("cost")).withColumn("jump", jump)
    return both.agg(F.count(F.lit(1)).alias("texts"), F.bool_and(F.col("c0") <= F.col("jump") * F.col("jump") + 1e-9).alias("start_within"), F.bool_and(F.col("c1") <= F.col("c0") + 1e-9).alias("final_within"))


@query("max_posterior", of_best("SELECT CAST(m AS INT) AS m, round(max(1 / product), 12) AS worst, round(min(log2(product)), 6) AS min_entropy FROM sol GROUP BY m"))
def max_posterior(spark, d):
    s = solved(spark, d)
    return s.groupBy("m").agg(F.round(F.max(1 / F.col("domain")), 12).alias("worst"), F.round(F.min("h_total"), 6).alias("min_entropy"))


@query(
    "max_posterior_corpus",
    of_best(
        "SELECT CAST(any_value(m) AS INT) AS m, CAST(pid // 1000000 AS BIGINT) AS doc_id, CAST(pid % 1000000 AS INT) AS seg_no, round(sum(log2(top * 1.0 / mass)), 6) AS log_worst FROM x GROUP BY pid",
        f""", {CHOSEN}, heavy AS (SELECT node, max(n) AS top, any_value(mass) AS mass FROM lv JOIN nv USING (node) GROUP BY node),
    x AS (SELECT ch.pid, ch.m, ch.i, CASE WHEN ch.level = 0 THEN 1 ELSE heavy.top END AS top, CASE WHEN ch.level = 0 THEN 1 ELSE heavy.mass END AS mass
      FROM ch JOIN ranked ON ranked.doc_id * {SEG} + ranked.seg_no = ch.pid AND ranked.i = ch.i JOIN path ON path.word = ranked.word AND path.level = ch.level LEFT JOIN heavy ON heavy.node = path.node AND ch.level > 0)""",
    ),
)
def max_posterior_corpus(spark, d):
    """Logarithm of the greatest chance of any original of a text when words occur as often as in the corpus: terms multiply."""
    from obscura.operators import lexicon, texts

    senses = settled(lexicon.first_sense(lexicon.vocabulary(docs(spark, d))), "senses")
    below = senses.select("n", F.explode(lexicon.levels(F.col("word"), F.col("lang"))).alias("node"))
    heavy = below.groupBy("node").agg((F.max("n") / F.sum("n")).alias("share"))
    best = solved(spark, d, more=("nodes",)).select("doc_id", "seg_no", "m", F.explode(F.arrays_zip(F.col("levels").alias("l"), texts.chosen_nodes(F.col("levels"), F.col("nodes")).alias("node"))).alias("x"))
    known = best.select("doc_id", "seg_no", "m", "x.l", "x.node").join(heavy, "node", "left")
    share = F.when(F.col("l") == 0, 1.0).otherwise(F.col("share"))
    return known.groupBy("doc_id", "seg_no").agg(F.first("m").alias("m"), F.round(F.sum(F.log2(share)), 6).alias("log_worst"))


@query("l_diversity", f"WITH {REPORT} SELECT region, count(DISTINCT segment) AS diversity, count(*) AS n FROM rec GROUP BY region")
def l_diversity(spark, d):
    return records(spark, d).groupBy("region").agg(F.countDistinct("segment").alias("diversity"), F.count(F.lit(1)).alias("n"))


@query(
    "domain_enumeration",
    "SELECT r_name, n_name, c_mktsegment FROM region JOIN nation ON n_regionkey = r_regionkey, (SELECT DISTINCT c_mktsegment FROM customer)",
)
def domain_enumeration(spark, d):
    """Every text that (region, any segment) may stand for."""
    nation, region = table(spark, d, "nation"), table(spark, d, "region")
    home = nation.join(region, F.col("n_regionkey") == F.col("r_regionkey")).select("r_name", "n_name")
    every = table(spark, d, "customer").agg(F.collect_set("c_mktsegment").alias("s"))
    return home.join(F.broadcast(every)).select("r_name", "n_name", F.explode("s").alias("c_mktsegment"))


@query(
    "worked_examples",
    """WITH a AS (SELECT split_part(p_name, ' ', -1) AS noun, count(DISTINCT p_name) AS v FROM part GROUP BY 1), b AS (SELECT (p_size - 1) // 5 AS band, count(DISTINCT p_size) AS v FROM part GROUP BY 1),
    b2 AS (SELECT (p_size - 1) // 25 AS wide, count(DISTINCT p_size) AS v FROM part GROUP BY 1), n AS (SELECT count(DISTINCT p_name) AS names, count(DISTINCT p_size) AS sizes FROM part),
    x AS (SELECT p_partkey % 3 AS k, p_partkey % 4 AS l, [1, a.v, names] AS va, [1, b.v, b2.v, sizes] AS vb
      FROM part JOIN a ON noun = split_part(p_name, ' ', -1) JOIN b ON band = (p_size - 1) // 5 JOIN b2 ON wide = (p_size - 1) // 25, n),
    y AS (SELECT k || ',' || l AS levels, va[k + 1]::DOUBLE AS v, vb[l + 1]::DOUBLE AS w FROM x)
    SELECT levels, v * w AS domain, round(log2(v) + log2(w), 6) AS bits, round(0.125 * pow(log2(v) + log2(w) - log2(20), 2) + 0.25 * (pow(log2(v) - log2(20) / 2, 2) + pow(log2(w) - log2(20) / 2, 2)), 6) AS cost, count(*) AS parts
    FROM y GROUP BY ALL""",
)
def worked_examples(spark, d):
    """Name and size of each part at levels that its key gives: what these choices measure for t = 20, by hand in the twin."""
    from obscura.queries.comparing import part_columns, row_problems

    p = search.with_target(row_problems(table(spark, d, "part"), "p_partkey", part_columns()), 20)
    x = search.priced(p.withColumn("levels", F.array((F.col("p_partkey") % 3).cast("int"), (F.col("p_partkey") % 4).cast("int"))))
    by = [cost.as_text(F.col("levels")).alias("levels"), "domain", F.round("h_total", 6).alias("bits"), F.round("cost", 6).alias("cost")]
    return x.select(*by).groupBy("levels", "domain", "bits", "cost").agg(F.count(F.lit(1)).alias("parts"))
