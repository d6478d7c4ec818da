"""Encoders: rows of the tables -> bit positions -> packed words.

Positions are built with DataFrame functions. Packing (rearrange, cut, pack) is a vectorised Arrow pass
by default, or pure expressions (``engine='sql'``), which the tests hold against each other.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import WORD, BitOrder, SlicePlan
from ..functions import bits
from ..schemas import fragment_schema

LETTER_PAIRS = 27 * 27


def clean_letters(text: Column, chars: int | None = None) -> Column:
    """Lower case, every run outside a-z one blank; optionally the first ``chars`` characters of that."""
    s = F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), "[^a-z]+", " ")
    return F.substring(s, 1, chars) if chars else s


def letter_pair_positions(text: Column, chars: int | None = None) -> Column:
    """27 * first + second over adjacent characters (blank 0, a 1 .. z 26); linear in the text."""
    letters = F.split(clean_letters(text, chars), "")
    letters = F.transform(F.filter(letters, lambda c: c != ""), lambda c: F.when(c == " ", F.lit(0)).otherwise(F.ascii(c) - 96))
    n = F.greatest(F.size(letters) - 1, F.lit(0))
    pairs = F.zip_with(F.slice(letters, F.lit(1), n), F.slice(letters, F.lit(2), n), lambda a, b: a * 27 + b)
    return F.array_sort(F.array_distinct(pairs))


def _sparse(df: DataFrame, fp_id: Column, positions: Column) -> DataFrame:
    out = df.select(fp_id.cast("long").alias("fp_id"), positions.cast("array<int>").alias("positions"))
    return out.withColumn("ones", F.size("positions"))


#: A-z are 1..26, every other byte is blank.
_LETTER = np.zeros(256, np.int16)
_LETTER[97:123] = range(1, 27)
_TEXT_PIECE, _ROW_PIECE = 4 << 20, 8_192


def letter_pair_lists(texts: pa.Array, chars: int | None = None) -> pa.ListArray:
    """Sorted distinct pair positions of each text, from its bytes: bytes outside a-z are blanks, runs of blanks one."""
    data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)
    offsets = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    code = _LETTER[data[offsets[0] : offsets[-1]]]
    offsets = offsets - offsets[0]
    lengths = np.diff(offsets)
    kept = code != 0
    kept[1:] |= code[:-1] != 0
    kept[offsets[:-1][lengths > 0]] = True
    place = np.append(0, np.cumsum(kept))[offsets]  # each text's place among the kept codes
    code, row = code[kept], np.repeat(np.arange(len(texts)), np.diff(place))
    if chars:
        within = np.arange(len(code)) - place[:-1][row] < chars
        code, row = code[within], row[within]
    pairs = np.flatnonzero(row[1:] == row[:-1])
    seen = np.zeros((len(texts), LETTER_PAIRS), bool)
    seen[row[pairs], code[pairs] * 27 + code[pairs + 1]] = True
    at = np.nonzero(seen)
    ends = np.append(0, np.cumsum(np.bincount(at[0], minlength=len(texts))))
    return pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(at[1].astype(np.int32)))


def letter_pairs(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", chars: int | None = None, engine: str = "arrow") -> DataFrame:
    """``engine='sql'`` builds the same positions by expressions, character by character (a check).

    The engines differ in one letter: the capital dotted I of Turkish is an i here and an i with a blank after it there.
    """
    if engine == "sql":
        return _sparse(df, F.col(id_col), letter_pair_positions(F.col(text_col), chars))

    def run(batches):
        for batch in batches:
            texts = pc.utf8_lower(pc.fill_null(batch.column(1).cast(pa.string()), ""))
            size = np.append(0, np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False)))
            a = 0
            while a < batch.num_rows:
                b = min(max(a + 1, int(np.searchsorted(size, size[a] + _TEXT_PIECE, "right")) - 1), a + _ROW_PIECE, batch.num_rows)
                lists = letter_pair_lists(texts.slice(a, b - a), chars)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), lists, pc.list_value_length(lists)], ["fp_id", "positions", "ones"])
                a = b

    return df.select(F.col(id_col).cast("long").alias("fp_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "fp_id long, positions array<int>, ones int")


def hashed_words(df: DataFrame, m: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Distinct a-z words, position = first 8 hex digits of the md5 modulo m."""
    words = F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce(F.col(text_col), F.lit(""))), F.lit("([a-z]+)"), 1))
    spots = F.transform(words, lambda w: F.pmod(F.conv(F.substring(F.md5(w), 1, 8), 16, 10).cast("long"), F.lit(m)).cast("int"))
    return _sparse(df, F.col(id_col), F.array_sort(F.array_distinct(spots)))


def sign_bits(df: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", over: float = 0.0) -> DataFrame:
    at = F.filter(F.transform(F.col(vector_col), lambda x, i: F.when(x > over, i)), lambda x: x.isNotNull())
    return _sparse(df, F.col(id_col), F.coalesce(at, F.array().cast("array<int>")))


def _grouped(df: DataFrame, key: str, position: Column) -> DataFrame:
    """Sets of positions of each key: distinct pairs first, so a group never exceeds the bit width."""
    pairs = df.select(F.col(key).cast("long").alias("fp_id"), position.cast("int").alias("pos")).where("fp_id is not null and pos is not null").distinct()
    return pairs.groupBy("fp_id").agg(F.array_sort(F.collect_list("pos")).alias("positions")).withColumn("ones", F.size("positions"))


#: Part types in alphabetical order are ranked 0..5 by :func:`basket`.
BASKET_BITS = 150


def basket(orders: DataFrame, lineitem: DataFrame, part: DataFrame) -> DataFrame:
    """What a customer ever bought: 25 brands x 6 types."""
    types = [r[0] for r in part.select("p_type").distinct().orderBy("p_type").collect()]
    rank = F.array_position(F.array(*map(F.lit, types)), F.col("p_type")) - 1
    rows = orders.join(lineitem, orders.o_orderkey == lineitem.l_orderkey).join(part, F.col("l_partkey") == F.col("p_partkey"))
    brand = F.regexp_extract("p_brand", r"(\d+)$", 1).cast("int")
    return _grouped(rows, "o_custkey", (brand - 1) * 6 + rank)


def part_suppliers(lineitem: DataFrame) -> DataFrame:
    return _grouped(lineitem, "l_partkey", F.col("l_suppkey"))


def hour_of_week(events: DataFrame) -> DataFrame:
    return _grouped(events, "user_id", F.weekday("ts") * 24 + F.hour("ts"))


def event_hours(events: DataFrame) -> DataFrame:
    """Event type (alphabetical rank) x hour of day."""
    types = [r[0] for r in events.select("event_type").distinct().orderBy("event_type").collect()]
    rank = F.array_position(F.array(*map(F.lit, types)), F.col("event_type")) - 1
    return _grouped(events, "user_id", rank * 24 + F.hour("ts"))


def event_props(events: DataFrame, m: int = 100) -> DataFrame:
    """The property ``k`` (0..m-1) of a user's events, read from JSON."""
    k = F.from_json("props", "k int")["k"]
    return _grouped(events, "user_id", F.when((k >= 0) & (k < m), k))


def page_pairs(pages: DataFrame) -> DataFrame:
    return letter_pairs(pages.select("page_id", F.regexp_replace("html", "<[^>]*>", " ").alias("text")), "page_id")


def turn_pairs(conversations: DataFrame) -> DataFrame:
    """Turns; the id packs (conv_id, turn), which keeps it free of a global rank."""
    return letter_pairs(conversations.select((F.col("conv_id") * 1_000_000 + F.col("turn")).alias("turn_id"), "text"), "turn_id")


def bench_pairs(benchmark: DataFrame) -> DataFrame:
    return letter_pairs(benchmark, "item_id")


def from_bitstring(df: DataFrame, id_col: str = "fp_id", bits_col: str = "bits") -> DataFrame:
    chars = F.filter(F.split(F.col(bits_col), ""), lambda c: c != "")
    at = F.filter(F.transform(chars, lambda c, i: F.when(c == "1", i)), lambda x: x.isNotNull())
    return _sparse(df, F.col(id_col), at)


def from_positions(df: DataFrame, id_col: str = "fp_id", positions_col: str = "positions") -> DataFrame:
    return _sparse(df, F.col(id_col), F.array_sort(F.array_distinct(F.col(positions_col))))


def from_int32_words(df: DataFrame, words_col: str = "ints", id_col: str = "fp_id") -> DataFrame:
    """Unsigned 32-bit words, bit 0 of word 0 first."""
    at = F.flatten(F.transform(F.col(words_col), lambda w, i: F.transform(F.filter(F.sequence(F.lit(0), F.lit(31)), lambda b: F.getbit(w.cast("long"), b) == 1), lambda b: i * 32 + b)))
    return _sparse(df, F.col(id_col), at)


def to_int32_words(df: DataFrame, m: int) -> DataFrame:
    """fp_id and ceil(m / 32) integers (as BIGINT, so the top bit stays unsigned)."""
    word = lambda i: F.aggregate(F.filter("positions", lambda p: (p >= 32 * i) & (p < 32 * i + 32)), F.lit(0).cast("long"), lambda a, p: a + F.pow(F.lit(2.0), p - 32 * i).cast("long"))
    return df.select("fp_id", F.array(*(word(i) for i in range(-(-m // 32)))).alias("ints"))


#: Bytes of the work matrix of :func:`pack`, one for each bit: 43,000 rows at 729 bits, 559 at 60,000.
_PACK_BYTES = 32 << 20


def pack(df: DataFrame, plan: SlicePlan, order: BitOrder | None = None, engine: str = "arrow") -> DataFrame:
    """Sparse rows -> fragments (:func:`schemas.fragment_schema`); padding bits stay 0."""
    order = order or BitOrder.identity(plan.m)
    place = [plan.place(order.new_of[p]) for p in range(plan.m)]
    schema = fragment_schema(plan)
    if engine == "sql":
        return _pack_sql(df, plan, place)
    spots, n_words = np.array(place), len(plan.all_words)
    bounds = np.cumsum([0] + [plan.words(j) for j in range(plan.k)]) * WORD

    step = max(1, _PACK_BYTES // (n_words * WORD))

    def run(batches):
        for batch in (b.slice(a, step) for b in batches for a in range(0, b.num_rows, step)):
            lists = batch.column(1)
            n = batch.num_rows
            flat = lists.flatten().to_numpy(zero_copy_only=False)
            lengths = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            rows = np.repeat(np.arange(n), lengths)
            at = spots[flat]
            counts = []
            matrix = np.zeros((n, n_words * WORD), np.uint8)
            matrix[rows, at] = 1
            words = np.packbits(matrix, axis=1, bitorder="little").view(np.int64).reshape(n, n_words)
            for a, b in zip(bounds[:-1], bounds[1:], strict=True):
                counts.append(pa.array(matrix[:, a:b].sum(1, dtype=np.int32)))
            columns = [batch.column(0), pa.array(lengths.astype(np.int32)), *counts, *(pa.array(words[:, i]) for i in range(n_words))]
            yield pa.RecordBatch.from_arrays(columns, schema.names)

    return df.select("fp_id", "positions").mapInArrow(run, schema)


def _pack_sql(df: DataFrame, plan: SlicePlan, place: list[int]) -> DataFrame:
    spots = F.array(*map(F.lit, place))
    moved = df.select("fp_id", F.transform("positions", lambda p: F.element_at(spots, p + 1)).alias("at"), F.size("positions").cast("int").alias("ones"))
    words, index = [], 0
    for j in range(plan.k):
        for name in plan.word_columns[j]:
            words.append(_within("at", index * WORD).alias(name))
            index += 1
    wide = moved.select("fp_id", "ones", *words)
    counts = [bits.ones(plan.word_columns[j]).alias(plan.counts[j]) for j in range(plan.k)]
    return wide.select("fp_id", "ones", *counts, *plan.all_words)


def _within(at: str, base: int) -> Column:
    """One word from the bit indices in [base, base + 64)."""
    own = F.filter(at, lambda p: (p >= base) & (p < base + WORD))
    return F.aggregate(own, F.lit(0).cast("long"), lambda a, p: a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), p - base)))


def as_word_array(fragments: DataFrame, plan: SlicePlan) -> DataFrame:
    """Portable form: fp_id, ones, words ARRAY<BIGINT>."""
    return fragments.select("fp_id", "ones", F.array(*plan.all_words).alias("words"))


def group_bits(fragments: DataFrame, plan: SlicePlan, key: str) -> DataFrame:
    """Bits that any member of a group has: ``bit_or`` per word (a partial aggregation)."""
    merged = fragments.groupBy(key).agg(*(F.bit_or(c).alias(c) for c in plan.all_words))
    counts = [bits.ones(plan.word_columns[j]).alias(plan.counts[j]) for j in range(plan.k)]
    return merged.select(F.col(key).alias("fp_id"), bits.ones(plan.all_words).alias("ones"), *counts, *plan.all_words)
