"""Cost, uniformity, utility and attack measures over solved problems.

``picked`` is the array of volumes of the chosen nodes, ``counts`` how often each
word of a unit occurs.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from obscura.operators import texts


def entropy_variance(picked: Column) -> Column:
    """Population variance of the term entropies of one text."""
    bits = F.transform(picked, lambda v: F.log2(v.cast("double")))
    n = F.size(picked)
    mean = F.aggregate(bits, F.lit(0.0), lambda a, x: a + x) / n
    return F.aggregate(F.transform(bits, lambda x: F.pow(x - mean, F.lit(2.0))), F.lit(0.0), lambda a, x: a + x) / n


def entropy_max(picked: Column) -> Column:
    return F.array_max(F.transform(picked, lambda v: F.log2(v.cast("double"))))


def word_counts(docs: DataFrame) -> DataFrame:
    """(doc_id, seg_no, word, n)."""
    return texts.tokens(texts.segments(docs)).groupBy("doc_id", "seg_no", "word").agg(F.count(F.lit(1)).alias("n"))


def likeness(counts: DataFrame, solved: DataFrame) -> DataFrame:
    """Cosine measures of each solved unit.

    A generalised term keeps 1/volume of its weight on the original word; a suppressed
    one keeps nothing. ``original`` divides by the norm of the original text twice,
    ``own`` by the norms of both texts.
    """
    kept = solved.select("doc_id", "seg_no", F.explode(F.arrays_zip("terms", "picked")).alias("x")).select("doc_id", "seg_no", F.col("x.terms").alias("word"), (1.0 / F.col("x.picked")).alias("share"))
    full = counts.join(kept, ["doc_id", "seg_no", "word"], "left").join(solved.select("doc_id", "seg_no"), ["doc_id", "seg_no"], "left_semi")
    f = F.coalesce("share", F.lit(1.0))
    plain = F.when(F.col("share").isNull(), F.col("n") * F.col("n")).otherwise(0)
    sums = full.groupBy("doc_id", "seg_no").agg(
        F.sum(F.col("n") * F.col("n")).alias("whole"), F.sum(F.col("n") * F.col("n") * f).alias("dot"), F.sum(F.pow(F.col("n") * f, F.lit(2.0))).alias("mine"), F.sum(plain).alias("plain")
    )
    return sums.select(
        "doc_id",
        "seg_no",
        (F.col("dot") / F.col("whole")).alias("original"),
        (F.col("dot") / F.sqrt(F.col("whole").cast("double")) / F.sqrt("mine")).alias("own"),
        (F.col("plain") / F.col("whole")).alias("suppressed"),
    )
