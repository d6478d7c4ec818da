"""Token counts by offset-mapped attribution.

A whole text is encoded once. Token spans follow from the tokens' byte lengths (byte-level tokens join to
the text's own bytes), sections are byte intervals, and tokens are joined with sections by their sorted
borders. A token that crosses borders is allocated by an explicit rule: ``most`` (default: to the section
that holds most of its bytes, the earlier of equal ones), ``start`` (to the section of its first byte)
or ``split`` (to each section by its share of bytes). Section counts so always sum to the text's tokens.

Sections are passages of ``span`` code points (the report's; their borders fall inside tokens, so the rule
acts), the sentences or the lines of a text (with their ends), or named fields joined by a separator that
belongs to the field before it (an empty one lets tokens cross from field to field). The vocabulary is a file of a public tokenizer, read once by the driver
and dealt to the executors (about 1 MB); its path is a parameter.

Defined results: null and empty texts have no tokens and no sections; texts of any length are encoded
whole; repeated rows are answered one by one; other columns are ignored; an empty table gives an empty
result; bytes that are no text can't occur in a string column.
"""

from __future__ import annotations

import base64

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import text_chunks

VOCABULARY = "/opt/tokenizers/byte_bpe_multi_50k.tiktoken"
#: Fixed value: the pattern that splits text before the merges of these vocabularies.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
RULES = ("most", "start", "split")

_loaded: dict[int, tuple] = {}


def encoder(raw: bytes):
    """(encoding, byte length of each token id), made once per worker."""
    key = hash(raw)
    if key not in _loaded:
        import tiktoken

        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, raw.splitlines())}
        length = np.zeros(max(ranks.values()) + 1, np.int64)
        for token, rank in ranks.items():
            length[rank] = len(token)
        _loaded[key] = tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={}), length
    return _loaded[key]


def allocate(token_ends: np.ndarray, borders: np.ndarray, rule: str) -> tuple[np.ndarray, int]:
    """(tokens of each section, tokens that cross a border). ``borders``: ends of the sections, the last the text's."""
    n = len(borders)
    starts = np.append(0, token_ends[:-1])
    first = np.searchsorted(borders, starts, "right")
    last = np.searchsorted(borders, token_ends - 1, "right")
    crossing = np.flatnonzero(last > first)
    if rule == "start" or not len(crossing):
        return np.bincount(first, minlength=n).astype(np.float64), len(crossing)
    whole = np.ones(len(token_ends), bool)
    whole[crossing] = False
    out = np.bincount(first[whole], minlength=n).astype(np.float64)
    lower = np.append(0, borders[:-1])
    two = crossing[last[crossing] == first[crossing] + 1]  # nearly all
    border = borders[first[two]]
    before, after = border - starts[two], token_ends[two] - border
    if rule == "most":
        np.add.at(out, first[two] + (after > before), 1)
    else:
        np.add.at(out, first[two], before / (before + after))
        np.add.at(out, first[two] + 1, after / (before + after))
    for t in crossing[last[crossing] > first[crossing] + 1].tolist():
        s = np.arange(first[t], last[t] + 1)
        share = np.minimum(borders[s], token_ends[t]) - np.maximum(lower[s], starts[t])
        if rule == "most":
            out[s[int(np.argmax(share))]] += 1
        else:
            out[s] += share / share.sum()
    return out, len(crossing)


def line_borders(text: bytes) -> np.ndarray:
    """Ends of the lines, each with its line end."""
    at = np.flatnonzero(np.frombuffer(text, np.uint8) == 10) + 1
    return at if len(at) and at[-1] == len(text) else np.append(at, len(text))


def sentence_borders(text: bytes) -> np.ndarray:
    """Ends of the sentences: behind . ! ? and behind a line end."""
    data = np.frombuffer(text, np.uint8)
    stop = (data == 46) | (data == 33) | (data == 63)
    end = stop & ~np.append(stop[1:], False) | (data == 10)
    at = np.flatnonzero(end) + 1
    return at if len(at) and at[-1] == len(text) else np.append(at, len(text))


def span_borders(text: bytes, span: int) -> np.ndarray:
    """Ends of passages of ``span`` code points."""
    begins = np.flatnonzero((np.frombuffer(text, np.uint8) & 0xC0) != 0x80)  # first bytes of the code points
    return np.append(begins[span::span], len(text))


#: Code points of a passage in the report.
SPAN = 400
_BORDERS = {"lines": line_borders, "sentences": sentence_borders, "spans": None}


def count_sections(docs: DataFrame, text_col: str = "text", keep: list[str] | None = None, vocabulary: str = VOCABULARY, rule: str = "most", sections: str = "lines", span: int = SPAN) -> DataFrame:
    """``keep`` columns with n_tokens, n_crossing and section_tokens (one number per section)."""
    if rule not in RULES:
        raise ValueError(f"rule is one of {RULES}")
    if sections not in _BORDERS or span < 1:
        raise ValueError(f"sections are one of {tuple(_BORDERS)}, of at least one code point")
    keep = keep or []
    if clash := {"n_tokens", "n_crossing", "section_tokens"} & set(keep):
        raise ValueError(f"kept columns {sorted(clash)} are named as added ones")
    borders = _BORDERS[sections] or (lambda raw: span_borders(raw, span))
    with open(vocabulary, "rb") as f:
        shared = docs.sparkSession.sparkContext.broadcast(f.read())

    def run(batches):
        encoding, length = encoder(shared.value)
        for rows, _, _ in text_chunks(batches, text_col):
            tokens, crossing, counts = [], [], []
            for text in rows.column(rows.schema.get_field_index(text_col)).to_pylist():
                if not text:
                    tokens.append(0)
                    crossing.append(0)
                    counts.append([])
                    continue
                ends = np.cumsum(length[encoding.encode_ordinary(text)])
                counted, n = allocate(ends, borders(text.encode()), rule)
                tokens.append(len(ends))
                crossing.append(n)
                counts.append(counted)
            yield pa.RecordBatch.from_arrays([*(rows.column(rows.schema.get_field_index(c)) for c in keep), pa.array(tokens, pa.int64()), pa.array(crossing, pa.int64()), pa.array(counts, pa.list_(pa.float64()))], [*keep, "n_tokens", "n_crossing", "section_tokens"])

    schema = docs.select(*keep).schema
    return docs.select(*dict.fromkeys([*keep, text_col])).mapInArrow(run, schema.add("n_tokens", "long").add("n_crossing", "long").add("section_tokens", T.ArrayType(T.DoubleType())))


def count_fields(df: DataFrame, fields: list[str], keep: list[str] | None = None, separator: str = "\n", vocabulary: str = VOCABULARY, rule: str = "most") -> DataFrame:
    """Tokens of several text columns encoded as one text: ``keep``, n_tokens and one ``tokens_<field>`` each."""
    if rule not in RULES:
        raise ValueError(f"rule is one of {RULES}")
    keep = keep or []
    with open(vocabulary, "rb") as f:
        shared = df.sparkSession.sparkContext.broadcast(f.read())

    def run(batches):
        encoding, length = encoder(shared.value)
        for batch in batches:
            columns = [batch.column(batch.schema.get_field_index(c)).to_pylist() for c in fields]
            totals, counted = [], []
            for values in zip(*columns, strict=True):
                parts = [(v or "") + (separator if i < len(fields) - 1 else "") for i, v in enumerate(values)]
                borders = np.cumsum([len(p.encode()) for p in parts])
                ends = np.cumsum(length[encoding.encode_ordinary("".join(parts))]) if borders[-1] else np.zeros(0, np.int64)
                own = allocate(ends, borders, rule)[0] if len(ends) else np.zeros(len(fields))
                totals.append(len(ends))
                counted.append(own)
            matrix = np.array(counted).reshape(len(counted), len(fields))
            yield pa.RecordBatch.from_arrays([*(batch.column(batch.schema.get_field_index(c)) for c in keep), pa.array(totals, pa.int64()), *(pa.array(matrix[:, i]) for i in range(len(fields)))], [*keep, "n_tokens", *(f"tokens_{c}" for c in fields)])

    schema = df.select(*keep).schema.add("n_tokens", "long")
    for c in fields:
        schema = schema.add(f"tokens_{c}", "double")
    return df.select(*dict.fromkeys([*keep, *fields])).mapInArrow(run, schema)


def token_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rule: str = "most", sections: str = "spans", **options) -> DataFrame:
    """(id, n_tokens, n_sections, n_crossing, largest_section, section_tokens) of each row; a section's tokens are whole
    numbers unless the rule is ``split``, whose shares are given to six places."""
    found = count_sections(docs.select(F.col(id_col).alias("own_id"), F.col(text_col).alias("own_text")), "own_text", ["own_id"], rule=rule, sections=sections, **options)
    number = (lambda x: F.format_string("%.6f", x)) if rule == "split" else (lambda x: x.cast("long").cast("string"))
    return found.select(
        F.col("own_id").alias(id_col), "n_tokens", F.size("section_tokens").cast("long").alias("n_sections"), "n_crossing", F.coalesce(F.array_max("section_tokens"), F.lit(0.0)).alias("largest_section"),
        F.array_join(F.transform("section_tokens", number), ",").alias("section_tokens"),
    )
