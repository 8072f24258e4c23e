"""Baselines: suppression, removal, unlinking, sibling swaps, full-domain k-anonymity."""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

MARK = "—"


def suppress(words: Column, terms: Column) -> Column:
    return F.array_join(F.transform(words, lambda w: F.when(F.array_contains(terms, w), F.lit(MARK)).otherwise(w)), " ")


def remove(words: Column, terms: Column) -> Column:
    return F.array_join(F.filter(words, lambda w: ~F.array_contains(terms, w)), " ")


def siblings(edge: DataFrame) -> DataFrame:
    """(child, swap): the next child of the same parent, the last one followed by the first."""
    w = Window.partitionBy("parent").orderBy("child")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return edge.select("child", "parent", F.coalesce(F.lead("child").over(w), F.first("child").over(whole)).alias("swap"))


def unlink(texts: DataFrame, records: DataFrame, attributes: list[str], k: int) -> DataFrame:
    """Drop attribute values of each text until it links to ``k`` records.

    Counts of every attribute subset are small aggregates, so each greedy step is a
    lookup: the value is dropped whose absence links the most records, ties by name.
    """
    def subset_key(keep: list[str]) -> str:
        return ",".join(keep)

    subsets = [list(c) for n in range(len(attributes), -1, -1) for c in combinations(attributes, n)]
    counted = {}
    for keep in subsets:
        counted[subset_key(keep)] = records.groupBy(*keep).agg(F.count(F.lit(1)).alias("n")) if keep else records.agg(F.count(F.lit(1)).alias("n"))
    wide = texts
    for keep in subsets:
        name = f"n_{subset_key(keep)}"
        side = counted[subset_key(keep)].withColumnRenamed("n", name)
        wide = wide.join(side, keep, "left") if keep else wide.join(F.broadcast(side))
        wide = wide.withColumn(name, F.coalesce(F.col(f"`{name}`"), F.lit(0)))
    kept = F.lit(subset_key(attributes))
    for _ in attributes:
        step = kept
        for keep in subsets:
            if not keep:
                continue
            options = [[a for a in keep if a != drop] for drop in keep]
            ranked = F.sort_array(F.array(*(F.struct((-F.col(f"`n_{subset_key(o)}`")).alias("n"), F.lit(d).alias("d"), F.lit(subset_key(o)).alias("s")) for d, o in zip(keep, options, strict=True))))
            here = (kept == subset_key(keep)) & (F.col(f"`n_{subset_key(keep)}`") < k)
            step = F.when(here, ranked[0]["s"]).otherwise(step)
        wide = wide.withColumn("__kept", step)
        kept = F.col("__kept")
    links = reduce(lambda a, s: F.when(F.col("__kept") == subset_key(s), F.col(f"`n_{subset_key(s)}`")).otherwise(a), subsets, F.lit(0).cast("bigint"))
    return wide.select(*texts.columns, F.col("__kept").alias("kept"), links.alias("links"))


def full_domain(rows: DataFrame, columns: dict[str, list[Column]], k: int) -> DataFrame:
    """(levels, height, groups, smallest) of every choice of one level a column, with ``ok``: all groups have ``k`` rows.

    One pass: each row is spread over the choices, which the schema bounds.
    """
    names = list(columns)
    choice = [[]]
    for n in names:
        choice = [[*c, i] for c in choice for i in range(len(columns[n]))]
    keys = [F.struct(F.lit(",".join(map(str, c))).alias("levels"), F.lit(sum(c)).alias("height"), F.concat_ws("|", *(columns[n][i] for n, i in zip(names, c, strict=True))).alias("g")) for c in choice]
    spread = rows.select(F.explode(F.array(*keys)).alias("x")).select("x.*")
    groups = spread.groupBy("levels", "height", "g").agg(F.count(F.lit(1)).alias("n"))
    return groups.groupBy("levels", "height").agg(F.count(F.lit(1)).alias("groups"), F.min("n").alias("smallest")).withColumn("ok", F.col("smallest") >= k)


def least_height(choices: DataFrame) -> DataFrame:
    """Of the choices of ``full_domain`` that are ``ok`` the one of least height, then most groups, then least levels."""
    order = F.struct(F.col("height"), -F.col("groups"), F.col("levels"))
    best = choices.where("ok").agg(F.min_by(F.struct("levels", "height", "groups", "smallest"), order).alias("x"))
    return best.where("x is not null").select("x.*")
