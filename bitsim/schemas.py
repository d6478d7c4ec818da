"""Row types of the engine; every schema is explicit, none is inferred."""

from __future__ import annotations

from pyspark.sql import types as T

from .config import SlicePlan


def sparse_schema(id_type: T.DataType | None = None) -> T.StructType:
    """fp_id, sorted distinct bit positions, number of ones."""
    return T.StructType([T.StructField("fp_id", id_type or T.LongType()), T.StructField("positions", T.ArrayType(T.IntegerType())), T.StructField("ones", T.IntegerType())])


def fragment_schema(plan: SlicePlan) -> T.StructType:
    """fp_id, ones, ones per slice, and the words of each slice as flat columns.

    Counts and words are never null: without null checks a pair's test stays small enough for the JIT.
    """
    fields = [T.StructField("fp_id", T.LongType()), T.StructField("ones", T.IntegerType(), False)]
    fields += [T.StructField(c, T.IntegerType(), False) for c in plan.counts]
    return T.StructType(fields + [T.StructField(c, T.LongType(), False) for c in plan.all_words])


def tier2_schema(plan: SlicePlan) -> T.StructType:
    return T.StructType(fragment_schema(plan).fields[: 2 + plan.k])


ANSWER = ("qid", "fp_id", "inter", "uni", "score")
