"""Mixing sources to target weights through a tree of domain, language and source.

Budgets go down the tree. At each node the children share the budget by weight, but
none gets more than its subtree can supply (its tokens times the epochs allowed);
what a child cannot take goes to its siblings, and only what a whole subtree lacks
reaches the siblings of an ancestor. Sharing is in whole tokens; less than one token
a child is lost to rounding.

A leaf with budget b and t tokens uses each document b div t times, and once more
those of a prefix of the next epoch: documents in the order of md5(seed:epoch:doc_id),
as long as the tokens before them are fewer than b mod t. The prefix is found
without sorting a leaf: tokens are summed by the first hexadecimal digits of the
order key, and only the documents of the digits in which the prefix ends are ranked.

Defined results: a null text has no tokens, a null lang or source is a node of its
own, named by the empty string; rows that share a doc_id stand or fall together; a
leaf without tokens is left out; an empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from obscura.llm.common import broadcast_if, settle, text_or_empty
from obscura.llm.quality import words_of

SEED = 17
EPOCHS = 2
#: Whole-number target weights; names that are not listed weigh 1.
DOMAIN_WEIGHTS = {"domain0": 4, "domain1": 3, "domain2": 2, "domain3": 1}
LANG_WEIGHTS = {"en": 6, "de": 2, "fr": 2, "es": 1}
SOURCE_WEIGHTS: dict[str, int] = {"src0": 2}
#: Hexadecimal digits of the order key by which tokens are summed first.
DIGITS = 3
TREE = ["domain", "lang", "source"]


def domain_of(source: Column) -> Column:
    """Four domains, by the number at the end of the source's name."""
    digits = F.regexp_extract(F.coalesce(source, F.lit("")), "([0-9]{1,9})$", 1)
    return F.concat(F.lit("domain"), (F.when(digits == "", F.lit(0)).otherwise(digits.try_cast("int")) % 4).cast("string"))


def placed(docs: DataFrame) -> list[Column]:
    """The leaf of a document."""
    return [domain_of(F.col("source")).alias("domain"), F.coalesce("lang", F.lit("")).alias("lang"), F.coalesce("source", F.lit("")).alias("source")]


def weight_of(name: str, weights: dict[str, int]) -> Column:
    if any(w != int(w) or w < 1 for w in weights.values()):
        raise ValueError("weights must be whole numbers of at least 1")
    found = F.lit(1)
    for k, w in sorted(weights.items()):
        found = F.when(F.col(name) == k, F.lit(w)).otherwise(found)
    return found.cast("bigint")


def share(nodes: DataFrame, parents: list[str], name: str, weights: dict[str, int]) -> DataFrame:
    """``nodes`` (parents, name, supply, budget of the parent) with the budget of each child.

    Children are ordered by how much weight their supply covers; those that the fair
    share of the rest would overfill are full, and form a prefix of that order.
    """
    scale = math.lcm(1, *weights.values())
    w = F.col("w")
    by = Window.partitionBy(*parents).orderBy(F.expr(f"supply * {scale}L div w"), name)
    whole = Window.partitionBy(*parents)
    wide = lambda c: c.cast("decimal(38,0)")
    ranked = nodes.withColumn("w", weight_of(name, weights)).withColumn("s0", F.coalesce(F.sum("supply").over(by.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    ranked = ranked.withColumn("w1", F.sum("w").over(by.rowsBetween(0, Window.unboundedFollowing)))
    full = (F.col("budget") >= F.col("s0")) & (wide(F.col("supply")) * wide(F.col("w1")) <= wide(F.col("budget") - F.col("s0")) * wide(w))
    ranked = ranked.withColumn("full", full)
    taken = F.sum(F.when(F.col("full"), F.col("supply")).otherwise(0)).over(whole)
    open_ = F.sum(F.when(F.col("full"), 0).otherwise(w)).over(whole)
    ranked = ranked.withColumn("rest", F.col("budget") - taken).withColumn("open", open_)
    fair = F.expr("cast(cast(rest as decimal(38,0)) * cast(w as decimal(38,0)) div cast(open as decimal(38,0)) as bigint)")
    return ranked.withColumn("budget", F.when(F.col("full"), F.col("supply")).otherwise(fair)).drop("w", "s0", "w1", "full", "rest", "open")


def budgets(leaves: DataFrame, total: Column, epochs: int, weights: tuple[dict[str, int], ...]) -> DataFrame:
    """Leaves (domain, lang, source, tokens) with the budget of each."""
    supplied = leaves.withColumn("supply", F.col("tokens") * epochs).withColumn("total", total)
    for depth in range(len(TREE)):
        keys = TREE[: depth + 1]
        nodes = supplied.groupBy(*keys).agg(F.sum("supply").alias("supply"), F.max("total" if depth == 0 else "budget").alias("budget"))
        shared = share(nodes, TREE[:depth], TREE[depth], weights[depth]).select(*keys, "budget")
        supplied = supplied.drop("budget").join(shared, keys)
    return supplied.select(*TREE, "tokens", "budget")


def order_key(epoch: Column, seed: int) -> Column:
    return F.md5(F.concat_ws(":", F.lit(str(seed)), epoch.cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))


def plan(docs: DataFrame, *, fraction: tuple[int, int] = (1, 1), epochs: int = EPOCHS, seed: int = SEED, weights: tuple[dict[str, int], ...] | None = None) -> DataFrame:
    """For each leaf: tokens, budget, full (whole epochs) and cut, the last order key of the prefix or null.

    The total budget is ``fraction`` of the corpus' tokens, as numerator and denominator.
    """
    weights = weights or (DOMAIN_WEIGHTS, LANG_WEIGHTS, SOURCE_WEIGHTS)
    sized = settle(docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), *placed(docs), F.size(words_of(text_or_empty())).cast("bigint").alias("n")), "sizes")
    leaves = sized.groupBy(*TREE).agg(F.sum("n").alias("tokens")).where("tokens > 0")
    total = F.expr(f"sum(tokens) over () * {fraction[0]}L div {fraction[1]}L")
    planned = settle(
        budgets(leaves, total, epochs, weights).select(*TREE, "tokens", "budget", F.expr("budget div tokens").alias("full"), F.expr("budget % tokens").alias("rest")), "plan"
    )
    small = broadcast_if(planned, planned.count())
    keyed = sized.join(small, TREE).where("rest > 0").select(*TREE, "rest", order_key(F.col("full"), seed).alias("key"), "n").withColumn("bin", F.substring("key", 1, DIGITS))
    bins = keyed.groupBy(*TREE, "bin").agg(F.sum("n").alias("n"), F.max("rest").alias("rest"))
    before = Window.partitionBy(*TREE).orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    edge = bins.withColumn("s", F.coalesce(F.sum("n").over(before), F.lit(0))).where("s < rest").groupBy(*TREE).agg(F.max("bin").alias("bin"), F.max("s").alias("s"))
    near = keyed.join(broadcast_if(edge, planned.count()), [*TREE, "bin"]).groupBy(*TREE, "key").agg(F.sum("n").alias("n"), F.max("rest").alias("rest"), F.max("s").alias("s"))
    running = F.col("s") + F.coalesce(F.sum("n").over(Window.partitionBy(*TREE).orderBy("key").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    cuts = near.withColumn("b", running).where("b < rest").groupBy(*TREE).agg(F.max("key").alias("cut"))
    return planned.join(cuts, TREE, "left").select(*TREE, "tokens", "budget", "full", "cut")


def times_column(seed: int, full: str = "full", cut: str = "cut") -> Column:
    """How often a document is used, over its leaf's ``full`` and ``cut``."""
    return (F.col(full) + F.when(order_key(F.col(full), seed) <= F.col(cut), 1).otherwise(0)).cast("bigint")


def chosen(docs: DataFrame, *, seed: int = SEED, **options) -> DataFrame:
    """doc_id, leaf, n_tokens and times of every document that is used."""
    planned = settle(plan(docs, seed=seed, **options), "cuts")
    small = broadcast_if(planned.select(*TREE, "full", "cut"), planned.count())
    rows = docs.select("doc_id", *placed(docs), F.size(words_of(text_or_empty())).cast("bigint").alias("n_tokens"))
    return rows.join(small, TREE).withColumn("times", times_column(seed)).where("times > 0").select("doc_id", *TREE, "n_tokens", "times")


def mix(docs: DataFrame, *, seed: int = SEED, **options) -> DataFrame:
    """The rows of ``docs`` themselves, each as often as it is used."""
    planned = settle(plan(docs, seed=seed, **options), "cuts")
    own = {c: f"__mix_{c}" for c in (*TREE, "full", "cut")}  # names that no table has
    small = broadcast_if(planned.select(*(F.col(c).alias(n) for c, n in own.items())), planned.count())
    leaf = dict(zip(TREE, (domain_of(F.col("source")), F.coalesce("lang", F.lit("")), F.coalesce("source", F.lit(""))), strict=True))
    used = docs.select("*", *(c.alias(own[k]) for k, c in leaf.items())).join(small, [own[c] for c in TREE])
    times = F.coalesce(times_column(seed, own["full"], own["cut"]), F.lit(0))
    return used.select(*docs.columns, F.explode(F.array_repeat(F.lit(1), times.cast("int"))).alias("__mix_nth")).select(*docs.columns)


def oracle(documents: str = "documents", fraction: tuple[int, int] = (1, 1), epochs: int = EPOCHS, seed: int = SEED) -> str:
    """SQL for ``chosen`` with the default weights."""

    def weight(name: str, weights: dict[str, int]) -> str:
        return f"CASE {name} " + " ".join(f"WHEN '{k}' THEN {w}" for k, w in weights.items()) + " ELSE 1 END" if weights else "1"

    parts = []
    tables = (DOMAIN_WEIGHTS, LANG_WEIGHTS, SOURCE_WEIGHTS)
    for depth, name in enumerate(TREE):
        keys, above = TREE[: depth + 1], TREE[:depth]
        over = f"PARTITION BY {', '.join(above)}" if above else ""
        scale = math.lcm(1, *tables[depth].values())
        budget = f"(SELECT CAST(sum(tokens) AS BIGINT) * {fraction[0]} // {fraction[1]} FROM leaves)" if not depth else "any_value(b.budget)"
        join = f" JOIN b{depth - 1} b USING ({', '.join(above)})" if depth else ""
        parts.append(f"""
n{depth} AS (SELECT {', '.join(keys)}, CAST(sum(tokens) * {epochs} AS BIGINT) AS supply, {budget} AS budget, {weight(name, tables[depth])} AS w FROM leaves{join} GROUP BY {', '.join(keys)}),
r{depth} AS (SELECT *, supply * {scale} // w AS r FROM n{depth}),
o{depth} AS (SELECT *, coalesce(sum(supply) OVER ({over} ORDER BY r, {name} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS s0,
  sum(w) OVER ({over} ORDER BY r, {name} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS w1 FROM r{depth}),
f{depth} AS (SELECT *, budget >= s0 AND supply::HUGEINT * w1 <= (budget - s0)::HUGEINT * w AS is_full FROM o{depth}),
b{depth} AS (SELECT {', '.join(keys)}, CAST(CASE WHEN is_full THEN supply ELSE (budget - sum(CASE WHEN is_full THEN supply ELSE 0 END) OVER ({over}))::HUGEINT * w
  // sum(CASE WHEN is_full THEN 0 ELSE w END) OVER ({over}) END AS BIGINT) AS budget FROM f{depth})""")
    return f"""
WITH docs AS (SELECT doc_id, 'domain' || CAST(coalesce(TRY_CAST(nullif(regexp_extract(coalesce(source, ''), '([0-9]{{1,9}})$', 1), '') AS INT), 0) % 4 AS VARCHAR) AS domain,
  coalesce(lang, '') AS lang, coalesce(source, '') AS source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS n_tokens FROM {documents}),
leaves AS (SELECT domain, lang, source, sum(n_tokens) AS tokens FROM docs GROUP BY ALL HAVING sum(n_tokens) > 0),
{','.join(parts)},
p AS (SELECT *, CAST(budget // tokens AS BIGINT) AS whole, CAST(budget % tokens AS BIGINT) AS rest FROM leaves JOIN b2 USING (domain, lang, source)),
k AS (SELECT d.*, whole, rest, md5('{seed}:' || whole || ':' || coalesce(CAST(doc_id AS VARCHAR), '')) AS key FROM docs d JOIN p USING (domain, lang, source)),
q AS (SELECT domain, lang, source, key, sum(n_tokens) AS n FROM k GROUP BY ALL),
c AS (SELECT domain, lang, source, key, coalesce(sum(n) OVER (PARTITION BY domain, lang, source ORDER BY key ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS s FROM q)
SELECT doc_id, domain, lang, source, CAST(n_tokens AS BIGINT) AS n_tokens, CAST(whole + CASE WHEN s < rest THEN 1 ELSE 0 END AS BIGINT) AS times
FROM k JOIN c USING (domain, lang, source, key) WHERE whole + CASE WHEN s < rest THEN 1 ELSE 0 END > 0
"""
