"""Near-duplicate classes by a multi-index Hamming join over b-bit minwise signatures.

Each text is a set of distinct word shingles. A signature holds ``HASHES`` = 32 minwise values cut to
16 bits, in 8 chunks of 4. By pigeonhole two signatures that differ in at most 15 values have a chunk
with at most one difference, so indexing every chunk under its four one-value-left-out keys finds all
pairs within that distance for certain (and most beyond: a pair at similarity 0.8 is missed only if all
8 chunks hold two differences or more, probability about 1e-6).

Groups stay linear where copies agree:
1. texts with equal sets form one class (partial aggregation; copies are never paired);
2. in each key's group every class is compared with the group's smallest class only (a star);
3. the links that hold on the full sets are contracted to components, and only then are members of
   one group that are still in different components compared, each pair in its first common key only. Of
   a group with many such members the left side is dealt over tiles of about ``TILE``, so a hot key is
   spread over as many tasks as its size asks for.
A pair goes on only if the odd sketches (1,024 parity bits of the sets) differ in no more bits than the
threshold allows for the symmetric difference. Parities differ at most once per differing shingle, so
this loses nothing; what passes is decided on the full shingle sets.

Defined results: null, empty and wordless texts have an empty set, are linked with nothing and are
their own component; a text of fewer words than a shingle is one shingle; rows with equal ids are one
document (their links unite, an empty row among them has their component); rows with a null id have a null component and are kept; other columns
are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import NON_SPACE, broadcast_if_small, discard, gram_hashes, materialise, mix, text_chunks, word_hashes, word_spans
from .components import components

HASHES, CHUNKS, LANES = 32, 8, 4
ODD_WORDS = 16
#: Members of a key group that one tile of the pair join holds on its left side.
TILE = 256
_rng = np.random.default_rng(20)
_XOR = _rng.integers(0, 1 << 32, HASHES, dtype=np.uint32)
_MUL = _rng.integers(0, 1 << 32, HASHES, dtype=np.uint32) | np.uint32(1)

SIG = [f"s{i}" for i in range(CHUNKS)]
ODD = [f"o{i}" for i in range(ODD_WORDS)]


def shingle_sets(data: np.ndarray, offsets: np.ndarray, k: int):
    """Distinct shingle hashes of all rows, sorted within each row: (hashes, row offsets)."""
    starts, ends, word_offsets = word_spans(data, offsets, NON_SPACE)
    words = word_hashes(data, starts, ends)
    n_words = np.diff(word_offsets)
    counts = np.where(n_words >= k, n_words - k + 1, (n_words > 0).astype(np.int64))
    bounds = np.concatenate([[0], np.cumsum(counts)])
    out = np.empty(int(bounds[-1]), np.uint64)
    grams = gram_hashes(words, k)
    for i, (a, n) in enumerate(zip(word_offsets[:-1].tolist(), n_words.tolist(), strict=True)):
        if n >= k:
            out[bounds[i] : bounds[i + 1]] = grams[a : a + n - k + 1]
            out[bounds[i] : bounds[i + 1]].sort()
        elif n:
            out[bounds[i]] = gram_hashes(words[a : a + n], n)[0]
    new = np.ones(len(out), bool)
    new[1:] = out[1:] != out[:-1]
    new[bounds[:-1][counts > 0]] = True
    kept = np.concatenate([[0], np.cumsum(new)])
    return out[new], kept[bounds]


def sketch(hashes: np.ndarray, bounds: np.ndarray):
    """(set hash 1, set hash 2, signature (n, 8), odd sketch (n, 16)) of the rows that have shingles."""
    sizes = np.diff(bounds)
    full = np.flatnonzero(sizes)
    first = bounds[:-1][full]
    h1 = np.add.reduceat(mix(hashes), first) if len(full) else np.zeros(0, np.uint64)
    h2 = np.add.reduceat(mix(hashes ^ np.uint64(0xA24BAED4963EE407)), first) if len(full) else np.zeros(0, np.uint64)
    short = (hashes >> np.uint64(32)).astype(np.uint32)
    signature = np.zeros((len(full), HASHES), np.uint16)
    for k in range(HASHES if len(full) else 0):
        v = short ^ _XOR[k]
        v *= _MUL[k]
        v ^= v >> np.uint32(15)
        v *= np.uint32(0x2C1B3C6D)
        low = np.minimum.reduceat(v, first)
        low ^= low >> np.uint32(13)
        low *= np.uint32(0x297A2D39)
        signature[:, k] = (low >> np.uint32(16)).astype(np.uint16)
    bits = ODD_WORDS * 64
    odd = np.zeros((len(full), ODD_WORDS), np.int64)
    step = max(1, (1 << 22) // bits)
    for a in range(0, len(full), step):  # parity counts of a few thousand rows at a time
        b = min(a + step, len(full))
        lo, hi = bounds[full[a]], bounds[full[b - 1] + 1]
        row = np.repeat(np.arange(b - a), sizes[full[a:b]])
        count = np.bincount(row * bits + (hashes[lo:hi] & np.uint64(bits - 1)).astype(np.int64), minlength=(b - a) * bits)
        odd[a:b] = np.packbits((count & 1).astype(np.uint8), bitorder="little").view(np.int64).reshape(b - a, ODD_WORDS)
    return full, h1.view(np.int64), h2.view(np.int64), np.ascontiguousarray(signature).view(np.int64), odd


def sketches(docs: DataFrame, id_col: str, text_col: str, k: int) -> DataFrame:
    def run(batches):
        for rows, data, offsets in text_chunks(batches, text_col):
            hashes, bounds = shingle_sets(data, offsets, k)
            full, h1, h2, sig, odd = sketch(hashes, bounds)
            place = np.full(rows.num_rows, -1)
            place[full] = np.arange(len(full))
            at, none = np.maximum(place, 0), place < 0
            columns = [h1, h2, *sig.T, *odd.T]
            spread = [pa.array(c[at] if len(full) else np.zeros(rows.num_rows, np.int64), pa.int64(), mask=none) for c in columns]
            yield pa.RecordBatch.from_arrays([rows.column(rows.schema.get_field_index(id_col)).cast(pa.int64()), pa.array(np.diff(bounds), pa.int64()), *spread], ["doc", "n", "h1", "h2", *SIG, *ODD])

    return docs.select(id_col, text_col).mapInArrow(run, ", ".join(f"{c} long" for c in ["doc", "n", "h1", "h2", *SIG, *ODD]))


def _signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def index_keys() -> Column:
    """The 32 one-value-left-out keys of a signature; the left-out lane holds the key's number."""
    keys = []
    for c in range(CHUNKS):
        for o in range(LANES):
            mask = _signed(~(0xFFFF << 16 * o) & (1 << 64) - 1)
            keys.append(F.col(SIG[c]).bitwiseAND(F.lit(mask)).bitwiseOR(F.lit((c * LANES + o + 1) << 16 * o)))
    return F.array(*keys)


def first_common(a: str, b: str) -> Column:
    """Number of the first key that two signatures share (columns are prefixed)."""
    out = None
    for c in range(CHUNKS):
        differ = F.col(f"{a}{SIG[c]}").bitwiseXOR(F.col(f"{b}{SIG[c]}"))
        for o in range(LANES):
            mask = _signed(~(0xFFFF << 16 * o) & (1 << 64) - 1)
            same = differ.bitwiseAND(F.lit(mask)) == 0
            out = F.when(same, c * LANES + o) if out is None else out.when(same, c * LANES + o)
    return out


def may_link(a: str, b: str, num: int, den: int) -> Column:
    """Lossless: odd sketches differ in no more bits than J >= num / den allows shingles."""
    differ = sum((F.bit_count(F.col(f"{a}{o}").bitwiseXOR(F.col(f"{b}{o}"))) for o in ODD[1:]), F.bit_count(F.col(f"{a}{ODD[0]}").bitwiseXOR(F.col(f"{b}{ODD[0]}"))))
    na, nb = F.col(f"{a}n"), F.col(f"{b}n")
    return (differ * (den + num) <= (na + nb) * (den - num)) & (na * den >= nb * num) & (nb * den >= na * num)


def _prefixed(classes: DataFrame, p: str) -> DataFrame:
    return classes.select(*(F.col(c).alias(f"{p}{c}") for c in ["rep", "n", *SIG, *ODD]))


def _verified(pairs: DataFrame, docs: DataFrame, id_col: str, text_col: str, k: int, num: int, den: int) -> DataFrame:
    """The pairs (a, b) whose full sets reach the threshold."""
    involved = broadcast_if_small(materialise(pairs.select(F.explode(F.array("a", "b")).alias("rep")).distinct(), "nd-involved"))
    texts = docs.select(F.col(id_col).cast("long").alias("rep"), F.col(text_col).alias("text_v")).join(involved, "rep", "left_semi")

    def sets(batches):
        for rows, data, offsets in text_chunks(batches, "text_v"):
            hashes, bounds = shingle_sets(data, offsets, k)
            raw = hashes.tobytes()
            yield pa.RecordBatch.from_arrays([rows.column(rows.schema.get_field_index("rep")), pa.array([raw[8 * x : 8 * y] for x, y in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)], pa.binary())], ["rep", "members"])

    full = materialise(texts.mapInArrow(sets, "rep long, members binary"), "nd-sets")
    joined = pairs.join(full.select(F.col("rep").alias("b"), F.col("members").alias("mb")), "b").join(full.select(F.col("rep").alias("a"), F.col("members").alias("ma")), "a")

    def check(batches):
        for batch in batches:
            a, b, mb, ma = (batch.column(batch.schema.get_field_index(c)) for c in ("a", "b", "mb", "ma"))
            hold = []
            for x, y in zip(ma, mb, strict=True):
                p, q = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                inter = len(np.intersect1d(p, q, assume_unique=True))
                hold.append(bool(inter) and den * inter >= num * (len(p) + len(q) - inter))
            yield pa.RecordBatch.from_arrays([a, b], ["a", "b"]).filter(pa.array(hold, pa.bool_()))

    return joined.mapInArrow(check, "a long, b long").distinct()


def link_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, num: int = 4, den: int = 5) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rows: doc, n, h1, h2; classes: h1, h2, component; ids: doc, component of ids that stand for several texts)."""
    rows = materialise(sketches(docs, id_col, text_col, k), "nd-sketch")
    known = rows.where("n > 0 and doc is not null")
    classes = materialise(known.groupBy("h1", "h2").agg(F.min("doc").alias("rep"), *(F.first(c).alias(c) for c in ["n", *SIG, *ODD])), "nd-classes")

    entries = classes.select("rep", F.posexplode(index_keys()).alias("number", "key"))
    shared = entries.groupBy("key").agg(F.min("rep").alias("center"), F.max("rep").alias("other")).where("center <> other").select("key", "center")
    members = materialise(entries.join(shared, "key"), "nd-members")

    star = members.where("rep <> center").select(F.col("center").alias("a"), F.col("rep").alias("b")).distinct()
    star = star.join(_prefixed(classes, "x_"), F.col("a") == F.col("x_rep")).join(_prefixed(classes, "y_"), F.col("b") == F.col("y_rep")).where(may_link("x_", "y_", num, den)).select("a", "b").distinct()
    star = materialise(star, "nd-star")
    links = materialise(_verified(star, docs, id_col, text_col, k, num, den), "nd-star-links")
    near = components(links)

    placed = members.select("key", "number", "rep").join(near.withColumnRenamed("node", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep"))
    placed = materialise(placed, "nd-placed")
    discard(star, links, members)
    sizes = placed.groupBy("key", "component").agg(F.count("*").alias("size")).groupBy("key")
    mixed = sizes.agg(F.max_by("component", F.struct("size", "component")).alias("major"), F.count("*").alias("parts"), (F.sum("size") - F.max("size")).alias("strays")).where("parts > 1")
    mixed = mixed.select("key", "major", F.ceil(F.col("strays") / TILE).cast("int").alias("tiles"))
    wide = placed.join(mixed, "key").join(classes.drop("h1", "h2"), "rep")
    wide = materialise(wide.select("key", "number", "rep", "component", "major", "tiles", "n", *SIG, *ODD), "nd-mixed")
    discard(placed)
    left = wide.where("component <> major").withColumn("tile", F.pmod(F.xxhash64("rep"), F.col("tiles")).cast("int")).drop("major", "tiles")
    left = left.select(F.col("key").alias("lkey"), F.col("tile").alias("ltile"), *(F.col(c).alias(f"x_{c}") for c in left.columns if c not in ("key", "tile")))
    right = wide.withColumn("tile", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))).drop("tiles")
    right = right.select("key", "tile", *(F.col(c).alias(f"y_{c}") for c in right.columns if c not in ("key", "tile")))
    # a pair is emitted under its first common key only
    once = (F.col("y_component") == F.col("y_major")) | (F.col("x_rep") < F.col("y_rep"))
    met = (F.col("lkey") == F.col("key")) & (F.col("ltile") == F.col("tile"))
    cross = left.join(right, met & (F.col("x_component") != F.col("y_component")) & once & may_link("x_", "y_", num, den) & (first_common("x_", "y_") == F.col("x_number")))
    cross = materialise(cross.select(F.col("x_rep").alias("a"), F.col("y_rep").alias("b")).distinct(), "nd-cross")
    rest = _verified(cross, docs, id_col, text_col, k, num, den)
    # rows that share an id are one document, so their classes are one component
    shape = F.struct("h1", "h2")
    several = rows.where("doc is not null").groupBy("doc").agg(F.min(shape).alias("first"), F.max(shape).alias("last")).where("first <> last").select("doc")
    theirs = known.join(several, "doc", "left_semi").select("doc", "h1", "h2").distinct().join(classes.select("h1", "h2", "rep"), ["h1", "h2"])
    theirs = materialise(theirs.select("doc", "rep"), "nd-ids")
    heads = theirs.groupBy("doc").agg(F.min("rep").alias("a"))
    same = theirs.join(heads, "doc").select("a", F.col("rep").alias("b"))
    links = materialise(near.select(F.col("node").alias("a"), F.col("component").alias("b")).union(rest).union(same).where("a <> b"), "nd-links")
    final = components(links)
    discard(wide, cross, links)
    placed = final.withColumnRenamed("node", "a")
    ids = heads.join(placed, "a", "left").select("doc", F.coalesce("component", "a").alias("id_component"))
    return rows, classes.select("h1", "h2", "rep").join(final.withColumnRenamed("node", "rep"), "rep", "left").select("h1", "h2", F.coalesce("component", "rep").alias("component")), ids


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, num: int = 4, den: int = 5) -> DataFrame:
    """(id, n_shingles, component_id, kept) for each row of ``docs``."""
    rows, classes, ids = link_classes(docs, id_col, text_col, k, num, den)
    rows = rows.select("doc", "n", "h1", "h2")
    full = rows.where("n > 0").join(classes, ["h1", "h2"], "left").select("doc", "n", "component")
    empty = rows.where("n = 0").join(ids, "doc", "left").select("doc", "n", F.col("id_component").alias("component"))
    out = full.unionByName(empty)
    component = F.when(F.col("doc").isNotNull(), F.coalesce("component", "doc"))
    return out.select(F.col("doc").alias(id_col), F.col("n").alias("n_shingles"), component.alias("component_id"), F.col("doc").eqNullSafe(component).alias("kept"))
