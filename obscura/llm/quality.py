"""Quality rules: counts of a text and a hashed n-gram log-likelihood ratio.

Hashed words and word pairs have a table each, so that pairs, of which a growing
corpus has ever more, do not fill the buckets of the words. For each table two
multinomials are counted, one over the trusted documents and one over the whole
corpus, which is also the prior of the first, so that a few trusted documents say
little. A document's score is the mean, over its n-grams, of log(p_trusted / p_raw);
it is kept if no base rule fails and the score reaches the cut-off. Executors run
DataFrame functions only.

The level of the scores depends on the load of the buckets, so the cut-off is read
from labels: it is where the share of trusted documents kept exceeds that of the
untrusted ones most. Trusted documents that set it are held out of the counts.

Defined results: a null text counts as empty (no words, ``base_failed``); repeated
rows are judged one by one; an empty table gives an empty result; only ``doc_id``
and ``text`` are looked at, so further columns of any name do not matter. Without
any trusted document both multinomials are equal and every score is 0, which is
kept. Without untrusted or held-out trusted documents of ``MIN_WORDS`` words the
cut-off is ``THRESHOLD`` and nothing is held out. Ties at the cut-off are kept.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from obscura.llm.common import BLANKS, broadcast_if, text_or_empty

#: Buckets of the hashed words and of the word pairs; also the sizes of the weight tables that are sent out.
BUCKETS = (1 << 16, 1 << 18)
#: Weight, in n-grams, of the raw multinomial of a table as the prior of the trusted one.
PRIOR = 16384.0
#: Decimals of a weight.
DIGITS = 4
#: Least mean log-ratio of a document that is kept, where labels cannot tell.
THRESHOLD = -0.1
#: One in so many trusted documents, by the hash of the id, sets the cut-off instead of the weights.
HELD = 4
#: Width of the score classes in which the cut-off is sought.
STEP = 0.001
#: Words of a window that counts as repeated.
WINDOW = 8
MIN_WORDS = 20
#: Characters of a plan's text.
PLAN_CHARS = 50_000
MAX_REPEAT_PERCENT = 30


def words_of(text: Column) -> Column:
    """The words ``[^\\x20\\x09-\\x0D]+`` of a text, in order."""
    bare = F.btrim(text, F.lit(BLANKS))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, "[ \\x09-\\x0D]+"))


def joined(hashes: Column, step: int) -> Column:
    """Hash of each entry with the one ``step`` places later; n - step entries."""
    n = F.size(hashes) - step
    pairs = F.zip_with(F.slice(hashes, F.lit(1), n), F.slice(hashes, F.lit(step + 1), n), lambda x, y: F.xxhash64(x, y))
    return F.when(n > 0, pairs).otherwise(F.array().cast("array<bigint>"))


def repeat_words(words: Column, windows: Column, width: int = WINDOW) -> Column:
    """Words that stand in a ``width``-word window found twice or more.

    ``windows`` holds a hash of each window. Equal windows have equal hashes, so a
    document without equal hashes has none; otherwise neighbours in hash order are
    compared word by word.
    """

    def covered(w: Column) -> Column:
        placed = F.sort_array(F.transform(w, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def same(s: Column, a: Column, b: Column) -> Column:
            x, y = F.get(s, a), F.get(s, b)
            return F.coalesce((x["h"] == y["h"]) & (F.slice(words, x["i"] + 1, width) == F.slice(words, y["i"] + 1, width)), F.lit(False))

        def starts(s: Column) -> Column:
            marked = F.transform(s, lambda x, k: F.struct(x["i"].alias("i"), (same(s, k, k - 1) | same(s, k, k + 1)).alias("twice")))
            return F.sort_array(F.transform(F.filter(marked, lambda x: x["twice"]), lambda x: x["i"]))

        def length(s: Column) -> Column:
            gaps = F.transform(s, lambda p, k: F.coalesce(F.least(F.get(s, k + 1) - p, F.lit(width)), F.lit(width)))
            return F.aggregate(gaps, F.lit(0), lambda a, g: a + g)

        return F.transform(F.transform(F.array(placed), starts), length)[0]

    return F.when(F.size(F.array_distinct(windows)) < F.size(windows), covered(windows)).otherwise(F.lit(0)).cast("bigint")


def prepared(docs: DataFrame) -> DataFrame:
    """doc_id, row (all columns), text, words, ``h1`` and ``h2``, the hashes of words and word pairs, and ``h8``, of the windows."""
    whole = F.struct(*docs.columns).alias("row")
    words = docs.select("doc_id", whole, text_or_empty().alias("text")).withColumn("words", words_of(F.col("text")))
    one = words.withColumn("h1", F.transform("words", lambda w: F.xxhash64(w)))
    two = one.withColumn("h2", joined(F.col("h1"), 1))
    # a window found twice repeats all its pairs: where fewer repeat, no window is hashed
    often = F.size("h2") - F.size(F.array_distinct("h2")) >= WINDOW - 1
    four = two.withColumn("h4", F.when(often, joined(F.col("h2"), 2)).otherwise(F.array().cast("array<bigint>")))
    return four.withColumn("h8", joined(F.col("h4"), 4)).drop("h4")


def base_counts() -> dict[str, Column]:
    """The counts of the base rules, over ``prepared`` columns."""
    lines = F.filter(F.split("text", "\n", -1), lambda x: x.rlike("[^ \\x09-\\x0D]"))
    return {
        "n_words": F.size("words").cast("bigint"),
        "word_chars": F.length(F.array_join("words", "")).cast("bigint"),
        "n_symbols": F.regexp_count("text", F.lit("[#*$%&|<>]")).cast("bigint"),
        "n_dup_lines": F.transform(F.array(lines), lambda x: F.size(x) - F.size(F.array_distinct(x)))[0].cast("bigint"),
        "n_repeat_words": repeat_words(F.col("words"), F.col("h8")),
    }


def _marked(docs: DataFrame, ids: DataFrame, how: str) -> DataFrame:
    """text and the columns of ``ids`` but ``doc_id``, of every document of an id; ``ids`` has one row an id.

    A null id meets no other. Only two columns of ``docs`` go in, so that names of its
    other columns cannot clash.
    """
    known = ids.withColumnRenamed("doc_id", "__id")
    texts = docs.select(F.col("doc_id").alias("__doc"), text_or_empty().alias("text"))
    return texts.join(broadcast_if(known, known.count()), F.col("__doc") == F.col("__id"), how).drop("__doc", "__id")


def weights(docs: DataFrame, trusted: DataFrame, buckets: tuple[int, int] = BUCKETS, prior: float = PRIOR) -> list[np.ndarray]:
    """The log-ratio of each bucket of words, and of each of pairs.

    ``trusted`` holds the ids of the trusted documents. Counting is aggregated in
    each task first, so that no bucket is hot; the driver gets a row a bucket.
    """
    ids = trusted.select("doc_id").dropna().distinct().withColumn("good", F.lit(True))
    words = _marked(docs, ids, "left").select(F.coalesce("good", F.lit(False)).alias("good"), words_of(F.col("text")).alias("words"))
    hashed = words.select("good", F.transform("words", lambda w: F.xxhash64(w)).alias("h1"))
    placed = F.concat(
        F.transform("h1", lambda h: F.pmod(h, F.lit(buckets[0])).cast("int")),
        F.transform(joined(F.col("h1"), 1), lambda h: (F.pmod(h, F.lit(buckets[1])) + buckets[0]).cast("int")),
    )
    counted = (
        hashed.select("good", F.explode(placed).alias("bucket"))
        .groupBy("bucket")
        .agg(F.count(F.lit(1)).alias("raw"), F.count(F.when(F.col("good"), 1)).alias("target"))
    ).toArrow()
    raw, target = np.zeros(sum(buckets)), np.zeros(sum(buckets))
    at = counted["bucket"].to_numpy()
    raw[at], target[at] = counted["raw"].to_numpy(), counted["target"].to_numpy()
    out = []
    for r, t in ((raw[: buckets[0]], target[: buckets[0]]), (raw[buckets[0] :], target[buckets[0] :])):
        ratio = (t * r.sum() / np.maximum(r, 1) + prior) / (t.sum() + prior)
        out.append(np.where((r > 0) & (t.sum() > 0), np.log(ratio), 0.0))
    return out


def constant(values: np.ndarray) -> Column:
    """An array of doubles as one constant in Spark's binary form.

    Its text in a plan is a name. The driver writes out and keeps the text of every
    node of a plan, at each change of it; an array of plain values would be there with
    all its entries, and with an object for each.
    """
    jvm = SparkSession.active()._jvm
    catalyst = jvm.org.apache.spark.sql.catalyst.expressions
    # the number of entries, a bit for each that is null, in whole words, and the entries
    raw = np.int64(len(values)).tobytes() + bytes(8 * -(-len(values) // 64)) + values.astype(np.float64).tobytes()
    held = catalyst.UnsafeArrayData()
    held.pointTo(bytearray(raw), jvm.org.apache.spark.unsafe.Platform.BYTE_ARRAY_OFFSET, len(raw))
    kind = jvm.org.apache.spark.sql.types.DataType.fromDDL("array<double>")
    return Column(jvm.org.apache.spark.sql.classic.ExpressionUtils.column(catalyst.Literal(held, kind)))


def score(fitted: list[np.ndarray]) -> Column:
    """Mean weight of the n-grams, over ``prepared`` columns."""

    def summed(grams: str, w: np.ndarray) -> Column:
        table = constant(np.array([float(f"{x:.{DIGITS}f}") for x in w.tolist()]))
        return F.aggregate(grams, F.lit(0.0), lambda a, h: a + F.get(table, F.pmod(h, F.lit(len(w))).cast("int")))

    total = summed("h1", fitted[0]) + summed("h2", fitted[1])
    n = F.size("h1") + F.size("h2")
    return F.when(n > 0, total / n).otherwise(F.lit(0.0))


def cut_off(docs: DataFrame, held: DataFrame, untrusted: DataFrame, fitted: list[np.ndarray]) -> float | None:
    """The score that parts held-out trusted from untrusted documents best; None where either is missing.

    All labelled documents of ``MIN_WORDS`` words count, each one's score rounded
    down to a class, so the driver gets a row a class. Of equal cuts the least
    is taken; it lies half-way between the classes it parts.
    """
    marked = held.select("doc_id", F.lit(True).alias("good")).unionByName(untrusted.select("doc_id", F.lit(False).alias("good")))
    known = marked.dropna().groupBy("doc_id").agg(F.max("good").alias("good"))
    some = _marked(docs, known, "inner").withColumn("doc_id", F.lit(0))
    scored = prepared(some).select(F.col("row.good").alias("good"), F.size("words").alias("n"), F.floor(score(fitted) / STEP).alias("place"))
    long = F.col("n") >= MIN_WORDS
    found = scored.groupBy("place").agg(F.count(F.when(long & F.col("good"), 1)).alias("yes"), F.count(F.when(long & ~F.col("good"), 1)).alias("no")).collect()
    rows = sorted((x["place"], x["yes"], x["no"]) for x in found if x["yes"] or x["no"])
    yes, no = sum(r[1] for r in rows), sum(r[2] for r in rows)
    if not yes or not no:
        return None
    cut, top, lost, caught = rows[0][0], 0, 0, 0
    for (below, y, n), (place, _, _) in zip(rows, rows[1:] + [(rows[-1][0] + 1, 0, 0)], strict=True):
        lost, caught = lost + y, caught + n
        if caught * yes - lost * no > top:
            cut, top = (below + place) / 2 + 0.5, caught * yes - lost * no
    return cut * STEP


def _judged(
    docs: DataFrame, trusted: DataFrame, untrusted: DataFrame | None = None, *, buckets: tuple[int, int] = BUCKETS, prior: float = PRIOR, threshold: float | None = None
) -> DataFrame:
    """``judge``, with the row itself."""
    docs.sparkSession.conf.set("spark.sql.maxPlanStringLength", PLAN_CHARS)  # the driver keeps the text of plans
    cut, fitted = threshold, None
    if cut is None and untrusted is not None:
        out = F.pmod(F.xxhash64("doc_id"), F.lit(HELD)) == 0
        fitted = weights(docs, trusted.where(~out), buckets, prior)
        cut = cut_off(docs, trusted.where(out), untrusted, fitted)
    if cut is None:
        cut, fitted = THRESHOLD, None
    fitted = weights(docs, trusted, buckets, prior) if fitted is None else fitted
    scored = prepared(docs).select("doc_id", "row", *(c.alias(k) for k, c in base_counts().items()), score(fitted).alias("score"), F.spark_partition_id().alias("part"))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))
    return scored.withColumn("base_failed", failed).withColumn("kept", ~F.col("base_failed") & (F.col("score") >= cut))


def judge(docs: DataFrame, trusted: DataFrame, untrusted: DataFrame | None = None, **options) -> DataFrame:
    """doc_id, the base counts, score, base_failed and kept of every document."""
    return _judged(docs, trusted, untrusted, **options).drop("row", "part")


def keep(docs: DataFrame, trusted: DataFrame, untrusted: DataFrame | None = None, **options) -> DataFrame:
    """The rows of the documents that are kept, with the columns of ``docs``.

    The filter also looks at the partition's number, which Catalyst cannot compute
    earlier: else it would push the filter, and with it every count, below the
    projections that share the words and hashes.
    """
    return _judged(docs, trusted, untrusted, **options).where("kept AND part >= 0").select("row.*")


def trusted_ids(labels: DataFrame) -> DataFrame:
    """Ids that some label calls good and none calls toxic."""
    return (
        labels.groupBy("doc_id")
        .agg(F.max("quality").alias("quality"), F.max("toxic").alias("toxic"))
        .where((F.col("quality") == 1) & (F.coalesce("toxic", F.lit(0)) == 0))
        .select("doc_id")
    )


def untrusted_ids(labels: DataFrame) -> DataFrame:
    """Ids that no label calls good and some label calls bad; what is good but toxic is neither."""
    return labels.groupBy("doc_id").agg(F.max("quality").alias("quality")).where(F.col("quality") == 0).select("doc_id")
