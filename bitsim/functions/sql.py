"""SQL names: temporary SQL functions (no Python at run time) and table functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_COMMON = "aggregate(zip_with(a, b, (x, y) -> bit_count(x & y)), 0, (s, x) -> s + x)"
_EITHER = "aggregate(zip_with(a, b, (x, y) -> bit_count(x | y)), 0, (s, x) -> s + x)"


def register(spark: SparkSession, empty_score: float = 1.0) -> None:
    """tanimoto(a, b), fp_ones(a), fp_common(a, b) over ARRAY<BIGINT>; bound_rows and fp_positions as table functions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fp_ones(a ARRAY<BIGINT>) RETURNS INT RETURN aggregate(a, 0, (s, x) -> s + bit_count(x))")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION fp_common(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS INT RETURN {_COMMON}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION tanimoto(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS DOUBLE RETURN coalesce(try_divide({_COMMON}, {_EITHER}), {float(empty_score)}D)")
    spark.udtf.register("bound_rows", _bound_rows())
    spark.udtf.register("fp_positions", _positions())


def _bound_rows():
    @F.udtf(returnType="ones: int")
    class BoundRows:
        def eval(self, ones: int, num: int, den: int):
            for n in range(-(-ones * num // den), ones * den // num + 1):
                yield (n,)

    return BoundRows


def _positions():
    @F.udtf(returnType="pos: int")
    class Positions:
        def eval(self, words: list[int]):
            for i, w in enumerate(words):
                w &= (1 << 64) - 1
                while w:
                    low = w & -w
                    yield (64 * i + low.bit_length() - 1,)
                    w ^= low

    return Positions


def register_search(spark: SparkSession, name: str, answers: DataFrame) -> None:
    """A search's answers as a view (a table function can't start jobs)."""
    answers.createOrReplaceTempView(name)


def or_words(df: DataFrame, key: str, words: list[str]) -> DataFrame:
    """Bits of a group, by the built-in ``bit_or`` (partial and final aggregation)."""
    return df.groupBy(key).agg(*(F.bit_or(w).alias(w) for w in words))


def or_words_arrow(df: DataFrame, key: str, word: str) -> DataFrame:
    """The same for one word as an Arrow grouped aggregate (a check of the built-in)."""
    import pandas as pd

    def fold(v: pd.Series) -> int:
        out = 0
        for x in v:
            out |= int(x)
        return out

    fold.__annotations__ = {"v": pd.Series, "return": int}
    return df.groupBy(key).agg(F.pandas_udf(fold, "long")(F.col(word)).alias(word))
