"""The measures as SQL functions and a table function, for users of ``spark.sql``."""

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, BooleanType, DoubleType, IntegerType, StructField, StructType

from obscura.operators import kernels

#: Temporary SQL functions; Catalyst inlines their bodies.
FUNCTIONS = {
    "domain_size": "(vols ARRAY<ARRAY<BIGINT>>, levels ARRAY<INT>) RETURNS DOUBLE RETURN aggregate(zip_with(levels, vols, (l, v) -> cast(get(v, l) AS DOUBLE)), 1D, (a, v) -> least(a * v, 1e300D))",
    "least_upper": "(vols ARRAY<ARRAY<BIGINT>>, t BIGINT) RETURNS ARRAY<INT> RETURN transform(vols, v -> "
    "cast(if(pow(element_at(v, -1), size(vols)) < t, size(v), array_position(transform(v, x -> pow(x, size(vols)) >= t), true)) - 1 AS INT))",
    "gen_cost": "(vols ARRAY<ARRAY<BIGINT>>, levels ARRAY<INT>, t BIGINT, alpha DOUBLE) RETURNS DOUBLE RETURN "
    "alpha / pow(size(vols), 2) * pow(aggregate(zip_with(levels, vols, (l, v) -> log2(get(v, l))), 0D, (a, x) -> a + x) - log2(t), 2) + "
    "(1 - alpha) / size(vols) * aggregate(zip_with(levels, vols, (l, v) -> pow(log2(get(v, l)) - log2(t) / size(vols), 2)), 0D, (a, x) -> a + x)",
}


@udtf(returnType="level int, node string")
class Climb:
    """Nodes of a word's path in the lexical tree, from the word upward."""

    def eval(self, word: str, lang: str):
        if word is None or lang is None:
            return
        yield 0, word
        h = min(len(word), 6)
        for k in range(h):
            yield k + 1, f"{lang}/{word[: h - k]}"
        yield h + 1, lang
        yield h + 2, "*"


@udtf(returnType="term int, level int")
class Neighbours:
    """Terms and levels of the texts one step away; ``sizes`` are the numbers of levels of each term."""

    def eval(self, levels: list[int], sizes: list[int]):
        for i, (l, n) in enumerate(zip(levels or [], sizes or [], strict=True)):
            for to in (l - 1, l + 1):
                if 0 <= to < n:
                    yield i, to


@pandas_udf(StructType([StructField("levels", ArrayType(IntegerType())), StructField("feasible", BooleanType())]))
def least_cost(vols: pd.Series, t: pd.Series, alpha: pd.Series) -> pd.DataFrame:
    """The exact uniform search of each problem of a batch."""
    found = [kernels.solve("min_cost_dominance", kernels.Scale([[int(x) for x in p] for p in v], int(k), a)) for v, k, a in zip(vols, t, alpha, strict=True)]
    return pd.DataFrame({"levels": [list(f.levels) for f in found], "feasible": [f.feasible for f in found]})


@pandas_udf(DoubleType())
def mean_bits(bits: pd.Series) -> float:
    return float(bits.mean())


def register(spark: SparkSession) -> None:
    for name, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    spark.udtf.register("climb", Climb)
    spark.udtf.register("neighbours", Neighbours)
    spark.udf.register("least_cost", least_cost)
    spark.udf.register("mean_bits", mean_bits)
