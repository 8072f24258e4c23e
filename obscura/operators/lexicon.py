"""The lexical tree: word, its prefixes of six letters down to one, language, all.

A word belongs to the language it occurs in most (its first sense). The volume of a
node is the number of words below it. Prefix paths are functions of the word, so
only volumes are looked up; nothing here is collected or cross joined.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WORD = r"\p{L}+"
#: Longest prefix that is a node.
PREFIX = 6
ROOT = "*"


def words_of(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(0))


def vocabulary(docs: DataFrame) -> DataFrame:
    """(word, lang, n)."""
    return counted(docs.select("lang", F.explode(words_of(F.col("text"))).alias("word"), F.lit(1).cast("bigint").alias("n")))


def counted(words: DataFrame) -> DataFrame:
    """The same of words that are counted in parts: (word, lang, n), several rows each."""
    return words.groupBy("word", "lang").agg(F.sum("n").alias("n"))


def first_sense(voc: DataFrame) -> DataFrame:
    """(word, lang, n): the language with most occurrences, ties alphabetical; n over all languages."""
    return voc.groupBy("word").agg(F.min_by("lang", F.struct(-F.col("n"), F.col("lang"))).alias("lang"), F.sum("n").alias("n"))


def levels(word: Column, lang: Column) -> Column:
    """Nodes of a word's path above itself, from the longest prefix to the root."""
    h = F.least(F.length(word), F.lit(PREFIX))
    prefixes = F.transform(F.sequence(F.lit(1), h), lambda k: F.concat(lang, F.lit("/"), F.substring(word, F.lit(1), h - k + 1)))
    return F.concat(prefixes, F.array(lang, F.lit(ROOT)))


def nodes(sense: DataFrame, same_depth: bool = False) -> DataFrame:
    """(node, volume, mass, mass_log): words and occurrences below each node.

    ``same_depth`` counts for each depth of base words apart (column ``depth``).
    """
    depth = F.least(F.length("word"), F.lit(PREFIX)).alias("depth")
    below = sense.select("n", depth, F.explode(levels(F.col("word"), F.col("lang"))).alias("node"))
    keys = ["node", "depth"] if same_depth else ["node"]
    return below.groupBy(*keys).agg(
        F.count(F.lit(1)).alias("volume"), F.sum("n").alias("mass"), F.sum(F.col("n") * F.log2("n")).alias("mass_log")
    )


def node_entropy(mass: str = "mass", mass_log: str = "mass_log") -> Column:
    """Entropy in bits of the words below a node, by their counts."""
    return F.log2(mass) - F.col(mass_log) / F.col(mass)


def is_upper(node: Column) -> Column:
    """Root, languages and prefixes of one letter: few nodes that hold large shares of all words."""
    return F.length(F.substring_index(node, "/", -1)) <= F.when(F.instr(node, "/") > 0, 1).otherwise(F.length(node))


def paths(sense: DataFrame) -> DataFrame:
    """(term, lang, path): path lists (level, node, volume, entropy) from the word to the root.

    The few nodes that many words share are broadcast; only longer prefixes are shuffled.
    """
    known = nodes(sense).select("node", "volume", node_entropy().alias("entropy"))
    steps = sense.select("word", "lang", F.posexplode(levels(F.col("word"), F.col("lang"))).alias("k", "node"))
    wide = steps.where(is_upper(F.col("node"))).join(F.broadcast(known.where(is_upper(F.col("node")))), "node")
    deep = steps.where(~is_upper(F.col("node"))).join(known.where(~is_upper(F.col("node"))), "node")
    step = F.struct((F.col("k") + 1).alias("level"), "node", "volume", "entropy")
    above = wide.unionByName(deep).groupBy("word").agg(F.first("lang").alias("lang"), F.sort_array(F.collect_list(step)).alias("above"))
    own = F.struct(F.lit(0).alias("level"), F.col("word").alias("node"), F.lit(1).cast("bigint").alias("volume"), F.lit(0.0).alias("entropy"))
    return above.select(F.col("word").alias("term"), "lang", F.concat(F.array(own), "above").alias("path"))


def volume_paths(sense: DataFrame) -> DataFrame:
    """(word, lang, volume, entropy): volumes and entropies from each word up to the root, as in ``paths`` but without nodes.

    A word is dealt out once, by its language and first two letters: all its longer
    prefixes lie there, sorted. Only one letter, language and root are counted apart.
    """
    h = F.least(F.length("word"), F.lit(PREFIX))
    at = [f"p{k}" for k in range(1, PREFIX + 1)]
    base = sense.select("word", "lang", "n", (F.col("n") * F.log2("n")).alias("nl"), *(F.substring("word", 1, k + 1).alias(p) for k, p in enumerate(at)))
    few = base.groupBy("lang", at[0]).agg(F.count(F.lit(1)).alias("v"), F.sum("n").alias("s"), F.sum("nl").alias("l"))
    bits = lambda s, l: F.log2(s) - l / s
    over = [Window.partitionBy("lang", at[0]), Window.partitionBy("lang"), Window.partitionBy(F.lit(0))]
    sums = [[F.sum(c).over(w) for c in ("v", "s", "l")] for w in over]
    few = few.select(F.col("lang").alias("lang_"), F.col(at[0]).alias("p_"), F.array(*(v for v, _, _ in sums)).alias("v_"), F.array(*(bits(s, l) for _, s, l in sums)).alias("e_"))
    deep = base.repartition("lang", at[1]).sortWithinPartitions("lang", *at[1:])
    for k in range(2, PREFIX + 1):  # a prefix holds all shorter ones, so that order and place stay
        w = Window.partitionBy("lang", *at[1:k])
        deep = deep.withColumn(f"v{k}", F.count(F.lit(1)).over(w)).withColumn(f"e{k}", bits(F.sum("n").over(w), F.sum("nl").over(w)))
    both = deep.join(F.broadcast(few), F.col("lang").eqNullSafe(F.col("lang_")) & (F.col(at[0]) == F.col("p_")))
    own = {"v": F.lit(1).cast("bigint"), "e": F.lit(0.0)}

    def path(c: str) -> Column:
        every = F.concat(F.array(*(F.col(f"{c}{k}") for k in range(PREFIX, 1, -1))), F.col(f"{c}_"))
        above = F.when(F.col("lang").isNull(), F.slice(f"{c}_", 3, 1)).otherwise(F.slice(every, F.lit(PREFIX + 1) - h, h + 2))
        return F.concat(F.array(own[c]), above)

    return both.select("word", "lang", path("v").alias("volume"), path("e").alias("entropy"))


def frequent(voc: DataFrame, most: int) -> DataFrame:
    """The ``most`` commonest words, ties alphabetical."""
    return voc.groupBy("word").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "word").limit(most).select("word")
