"""Near-duplicate documents: a multi-index Hamming join over b-bit MinHash signatures, confirmed on full shingle sets.

A signature is ``chunks * width`` symbols of ``b`` = 16 bits, one for each MinHash function; its distance is the number of symbols
that differ.  It is split into ``chunks`` chunks.  By the pigeonhole principle two signatures within ``chunks * (errors + 1) - 1``
have a chunk with at most ``errors`` differing symbols, so enumerating every way to leave out ``errors`` symbols of each chunk as
a join key finds all pairs within that distance, none lost.  (Leaving a symbol out stands for its 2^16 substitutions.)
With the defaults (14 chunks of 5 symbols, 1 error) that is every pair within 27 of 70; a pair of Jaccard similarity
0.75 differs in 17.5 symbols on average, and one beyond the guarantee is still met by some chunk, with all 14 missing in 8e-7.

Pairs are never expanded within a bucket of copies:
1. documents with the same shingle set become one class;
2. each class in a bucket is linked to the bucket's first class (by members, then by id), links are confirmed on full sets, and components are formed;
3. only classes of one bucket that are still in different components are paired, if longer signatures (1536 symbols) leave a chance above
   3e-7 that they are similar enough; again confirmed on full sets.  A pair inside one component can't change the result, so no link between components is lost.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations
from math import comb, sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .graph import connected_components
from .text import SHINGLE, Words, minhash, mix, rows_of_bytes, set_hashes, slices, small_batches, written

CHUNKS, WIDTH, ERRORS = 14, 5, 1
#: Bits of a symbol, and deviations from the mean distance, that pairs of the second step are held against.
BITS, DEVIATIONS = 4, 5.5
#: Symbols, bits and deviations of the longer signatures of the third step: a pair of similarity 0.75 is missed in 3e-7.
LONG, LONG_BITS, LONG_DEVIATIONS = 1536, 2, 5.0
#: Classes that may be broadcast (40 MB); above that the same join shuffles.
BROADCAST_IDS = 1_000_000


def allowed_distance(symbols: int, bits: int, similarity: float, deviations: float) -> int:
    """Symbols that differ in their low bits, which a pair of this similarity exceeds by chance beyond so many deviations only."""
    p = (1 - similarity) * (1 - 0.5**bits)
    return int(symbols * p + deviations * sqrt(symbols * p * (1 - p))) + 1


def signatures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", symbols: int = CHUNKS * WIDTH, shingle: int = SHINGLE) -> DataFrame:
    """(id, t, n, h1, h2, sig) of each row: hash of its text, size and 128-bit hash of its set of word shingles, and its MinHash symbols.

    A null text is an empty one; without words n = 0, and sig is null.
    """

    def batches(it):
        for batch in it:
            for rows, data, offsets in slices(batch, "text"):
                words = Words(data, offsets, lower=True)
                values, to = words.shingles(shingle)
                n, h1, h2 = set_hashes(values, to)
                full = np.flatnonzero(n)
                sig = rows_of_bytes(minhash(values, np.append(to[:-1][full], to[-1]), symbols))
                place = np.cumsum(n > 0) - 1
                yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(1), pa.array(n, pa.int64()), pa.array(h1.view(np.int64)), pa.array(h2.view(np.int64)), sig.take(pa.array(place, mask=n == 0))], ["id", "t", "n", "h1", "h2", "sig"])

    text = F.col(text_col).cast("string")
    return docs.select(F.col(id_col).cast("long").alias("id"), F.hash(text).alias("t"), text.alias("text")).mapInArrow(batches, "id long, t int, n long, h1 long, h2 long, sig binary")


def chunk_keys(reps: DataFrame, chunks: int = CHUNKS, width: int = WIDTH, errors: int = ERRORS) -> DataFrame:
    """(key, id): for each chunk and each choice of symbols left out, a 64-bit key of chunk, choice and the symbols kept."""
    kept = list(combinations(range(width), width - errors))
    place = np.random.default_rng(11).integers(1, 1 << 63, width, dtype=np.uint64) * np.uint64(2) + np.uint64(1)

    def batches(it):
        for batch in it:
            for at in range(0, batch.num_rows, 4096):
                part = batch.slice(at, 4096)
                sig = np.frombuffer(b"".join(part.column(1).to_pylist()), np.uint16).reshape(part.num_rows, chunks, width).astype(np.uint64)
                keys = np.empty((part.num_rows, chunks, len(kept)), np.uint64)
                for j, k in enumerate(kept):
                    packed = np.zeros(sig.shape[:2], np.uint64)
                    for i in k:
                        packed = mix(packed + sig[:, :, i] * place[i] + np.uint64(i + 1))
                    keys[:, :, j] = mix(packed + (np.arange(chunks, dtype=np.uint64) * np.uint64(len(kept)) + np.uint64(j)) * np.uint64(0x9E3779B97F4A7C15))
                ids = np.repeat(part.column(0).to_numpy(zero_copy_only=False), chunks * len(kept))
                yield pa.RecordBatch.from_arrays([pa.array(keys.reshape(-1).view(np.int64)), pa.array(ids)], ["key", "id"])

    return reps.select("id", "sig").mapInArrow(batches, "key long, id long")


def _planes(sig: np.ndarray, bits: int) -> list[pa.Array]:
    """The low ``bits`` bits of each symbol as bit planes, 64 symbols to a long: block by block, plane by plane."""
    rows, symbols = sig.shape
    blocks = -(-symbols // 64)
    full = np.zeros((rows, blocks * 64), np.uint16)
    full[:, :symbols] = sig
    packed = [np.packbits((full >> k & 1).astype(np.uint8), axis=1, bitorder="little").reshape(rows, blocks, 8).copy().view("<i8")[:, :, 0] for k in range(bits)]
    return [pa.array(np.ascontiguousarray(packed[k][:, j])) for j in range(blocks) for k in range(bits)]


def _plane_columns(symbols: int, bits: int) -> list[str]:
    return [f"s{i}" for i in range(-(-symbols // 64) * bits)]


def traits_of(reps: DataFrame, symbols: int, bits: int) -> DataFrame:
    """(id, n, s0, s1, ...): signatures as bit planes, so that distances stay in generated code."""
    names = _plane_columns(symbols, bits)

    def batches(it):
        for batch in it:
            if batch.num_rows:
                sig = np.frombuffer(b"".join(batch.column(2).to_pylist()), np.uint16).reshape(batch.num_rows, symbols)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *_planes(sig, bits)], ["id", "n", *names])

    return reps.select("id", "n", "sig").mapInArrow(batches, "id long, n long, " + ", ".join(f"{c} long" for c in names))


def _own_class(rows: pa.RecordBatch, values: np.ndarray, to: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(rows whose set is that of the class they were fetched for, sizes): rows may share an id."""
    n, h1, h2 = set_hashes(values, to)
    want = [rows.column(k).to_numpy(zero_copy_only=False) for k in (1, 2, 3)]
    return np.flatnonzero((n > 0) & (n == want[0]) & (h1.view(np.int64) == want[1]) & (h2.view(np.int64) == want[2])), n


def long_traits(texts: DataFrame, symbols: int, bits: int, shingle: int = SHINGLE) -> DataFrame:
    """The same, straight from texts_of(), for signatures too long to keep as symbols."""
    names = _plane_columns(symbols, bits)

    def batches(it):
        for batch in it:
            for rows, data, offsets in slices(batch, "text"):
                values, to = Words(data, offsets, lower=True).shingles(shingle)
                own, n = _own_class(rows, values, to)
                full = np.flatnonzero(np.diff(to))
                sig = minhash(values, np.append(to[:-1][full], to[-1]), symbols, seed=13)[np.isin(full, own)]
                yield pa.RecordBatch.from_arrays([rows.column(0).take(pa.array(own)), pa.array(n[own], pa.int64()), *_planes(sig, bits)], ["id", "n", *names])

    return texts.mapInArrow(batches, "id long, n long, " + ", ".join(f"{c} long" for c in names))


def _near(symbols: int, bits: int, percent: int, deviations: float) -> Column:
    """Whether rows x and y may reach the similarity: by set sizes, and by the number of symbols that differ in their low bits."""
    far = F.lit(0)
    for j in range(-(-symbols // 64)):
        d = None
        for k in range(bits):
            one = F.col(f"x.s{j * bits + k}").bitwiseXOR(F.col(f"y.s{j * bits + k}"))
            d = one if d is None else d.bitwiseOR(one)
        far = far + F.bit_count(d)
    return (F.least("x.n", "y.n") * 100 >= F.greatest("x.n", "y.n") * percent) & (far <= allowed_distance(symbols, bits, percent / 100, deviations))


def shingle_sets(texts: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """(id, own): the sorted distinct shingle hashes of texts_of(), as bytes."""

    def batches(it):
        for batch in it:
            for rows, data, offsets in slices(batch, "text"):
                values, to = Words(data, offsets, lower=True).shingles(shingle)
                full, _ = _own_class(rows, values, to)
                own = [np.unique(values[to[g] : to[g + 1]]).tobytes() for g in full]
                yield pa.RecordBatch.from_arrays([rows.column(0).take(pa.array(full)), pa.array(own, pa.binary())], ["id", "own"])

    return texts.mapInArrow(batches, "id long, own binary")


def texts_of(docs: DataFrame, classes: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, n, h1, h2, text): the texts of the rows whose id is ``first`` of one of ``classes`` (first, id, n, h1, h2): by broadcast up to BROADCAST_IDS classes, else by shuffle."""
    classes = classes.select("first", "id", "n", "h1", "h2")
    classes = F.broadcast(classes) if classes.count() <= BROADCAST_IDS else classes
    texts = docs.select(F.col(id_col).cast("long").alias("first"), F.col(text_col).cast("string").alias("text"))
    return texts.join(classes, "first").select("id", "n", "h1", "h2", "text")


def confirmed(pairs: DataFrame, sets_of: Callable[[DataFrame], DataFrame], percent: int) -> DataFrame:
    """The pairs (a, b) for which 100 * |A and B| >= percent * |A or B| on full shingle sets; sets_of(ids) gives (id, own)."""

    def batches(it):
        for batch in it:
            keep = np.zeros(batch.num_rows, bool)
            for i, (x, y) in enumerate(zip(batch.column(2), batch.column(3), strict=True)):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                both = np.sort(np.concatenate([x, y]), kind="stable")
                common = int((both[1:] == both[:-1]).sum())
                keep[i] = len(both) and 100 * common >= percent * (len(both) - common)
            yield batch.select([0, 1]).filter(pa.array(keep))

    ids = written(pairs.select(F.col("a").alias("id")).unionAll(pairs.select(F.col("b").alias("id"))).distinct(), "ids")
    sets = written(sets_of(ids), "sets")
    if sets.count() > ids.count():  # repeated rows
        sets = sets.dropDuplicates(["id"])
    joined = pairs.join(sets.select(F.col("id").alias("a"), F.col("own").alias("x")), "a").join(sets.select(F.col("id").alias("b"), F.col("own").alias("y")), "b")
    return joined.select("a", "b", "x", "y").mapInArrow(batches, "a long, b long")


def numbered(reps: DataFrame) -> DataFrame:
    """Classes (.., members, first), written, with an id: a number, the less the more members a class has, then the smaller its first row is.  A class that many are copies of is
    the likeliest to be similar to the others of its buckets, so pivots are taken by least id."""
    ranged = reps.repartitionByRange(F.col("members").desc(), "first").sortWithinPartitions(F.col("members").desc(), "first")
    return written(ranged.withColumn("id", F.monotonically_increasing_id()), "classes")


def linked(reps: DataFrame, sets_of: Callable[[DataFrame], DataFrame], long_of: Callable[[DataFrame], DataFrame], percent: int, chunks: int = CHUNKS, width: int = WIDTH, errors: int = ERRORS) -> DataFrame:
    """(node, component): the components of more than one class over links of at least ``percent`` / 100; component is the smallest id in it.

    reps: (id, n, sig), classes with different sets; sets_of(ids) and long_of(ids) give their full sets (id, own) and longer signatures (id, n, s0, ...).
    """
    symbols = chunks * width
    keyed = chunk_keys(reps, chunks, width, errors)
    pivots = keyed.groupBy("key").agg(F.min("id").alias("p"), F.max("id").alias("q")).where("p < q").select("key", "p")
    members = written(keyed.join(pivots, "key"), "buckets")
    traits = written(traits_of(reps, symbols, BITS), "traits")
    near = _near(symbols, BITS, percent, DEVIATIONS)

    first = members.where("id <> p").select(F.col("p").alias("a"), F.col("id").alias("b")).distinct()
    first = first.join(traits.alias("x"), F.col("a") == F.col("x.id")).join(traits.alias("y"), F.col("b") == F.col("y.id")).where(near).select("a", "b")
    links = written(confirmed(written(first, "pairs"), sets_of, percent), "links")
    labels = written(connected_components(links), "labels")

    # What is left: classes that share a bucket with a class of another component.
    placed = members.select("key", "id").join(labels.withColumnRenamed("node", "id"), "id", "left").select("key", "id", F.coalesce("component", "id").alias("c"))
    mixed = placed.groupBy("key").agg(F.min("c").alias("c0"), F.max("c").alias("c1")).where("c0 < c1").select("key")
    left = written(placed.join(mixed, "key"), "mixed")
    ids = written(left.select("id").distinct(), "ids")
    long = long_of(ids).dropDuplicates(["id"])
    keys = left.groupBy("id").agg(F.collect_set("key").alias("keys"))  # chunks * choices at most
    left = left.join(written(long.join(keys, "id"), "traits"), "id")
    near = _near(LONG, LONG_BITS, percent, LONG_DEVIATIONS)
    # A pair is taken in one of the buckets that it shares, the one of the least key.
    once = F.array_min(F.array_intersect("x.keys", "y.keys")) == F.col("x.key")
    second = left.alias("x").join(left.alias("y"), (F.col("x.key") == F.col("y.key")) & (F.col("x.c") < F.col("y.c")) & near & once)
    second = written(second.select(F.col("x.id").alias("a"), F.col("y.id").alias("b")), "pairs")
    more = confirmed(second, sets_of, percent)
    # Links between components, by the components' names: the first round's stars need no second look.
    renamed = labels.select(F.col("node").alias("a"), F.col("component").alias("ca"))
    more = more.join(renamed, "a", "left").join(renamed.select(F.col("a").alias("b"), F.col("ca").alias("cb")), "b", "left").select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b"))
    merged = connected_components(more).select(F.col("node").alias("component"), F.col("component").alias("top"))
    single = merged.join(labels, "component", "left_anti").select(F.col("component").alias("node"), F.col("top").alias("component"))
    return written(labels.join(merged, "component", "left").select("node", F.coalesce("top", "component").alias("component")).unionAll(single), "labels")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 75, shingle: int = SHINGLE, chunks: int = CHUNKS, width: int = WIDTH, errors: int = ERRORS) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every row of ``docs``: see judged()."""
    return judged(docs, id_col, text_col, percent, shingle, chunks, width, errors).select("doc_id", "n_shingles", "component_id", "kept")


def judged(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 75, shingle: int = SHINGLE, chunks: int = CHUNKS, width: int = WIDTH, errors: int = ERRORS) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept, text_hash, group_no) for every row of ``docs``.

    component_id is the smallest id reachable over links of at least ``percent`` / 100 Jaccard similarity; kept marks that document.
    Ids are taken as keys: of rows that share an id each is judged by its own text.  A row without an id is never linked and always
    kept, with a null component.  group_no tells groups of more than one row apart, also where they share the smallest id; null for a row alone.  Empty and null texts have no shingles and no links.  Extra columns of ``docs`` are ignored.  An empty table gives an empty result.
    """
    small_batches(docs.sparkSession)
    rows = written(signatures(docs, id_col, text_col, chunks * width, shingle), "signatures")
    live = rows.where("n > 0 and id is not null")
    reps = live.groupBy("n", "h1", "h2").agg(F.min("id").alias("first"), F.count("*").alias("members"), F.first("sig").alias("sig"))
    reps = numbered(reps)
    texts = lambda ids: texts_of(docs, reps.join(ids, "id", "left_semi"), id_col, text_col)
    labels = linked(reps, lambda ids: shingle_sets(texts(ids), shingle), lambda ids: long_traits(texts(ids), LONG, LONG_BITS, shingle), percent, chunks, width, errors)

    classes = reps.select("n", "h1", "h2", "id", "first", "members").join(labels.withColumnRenamed("node", "id"), "id", "left").where("members > 1 or component is not null")
    classes = written(classes.select("n", "h1", "h2", "first", F.coalesce("component", "id").alias("c")), "classes")
    names = classes.groupBy("c").agg(F.min("first").alias("component"))
    out = rows.select("id", "t", "n", "h1", "h2").join(classes.join(names, "c").select("n", "h1", "h2", "c", "component"), ["n", "h1", "h2"], "left")
    component = F.when(F.col("id").isNull(), F.lit(None).cast("long")).otherwise(F.coalesce("component", "id"))
    return out.select(F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"), F.col("t").alias("text_hash"), F.when(F.col("id").isNotNull(), F.col("c")).alias("group_no"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each group of near-duplicates: the one of the smallest id (then of the smallest text hash, and of rows equal in both the first by the other columns).

    Rows are told apart by id and text: a row whose id is that of a row that goes stays if its own text is in no group.  Rows without an id or without words stay.
    """
    found = written(judged(docs, id_col, text_col).where("group_no is not null").select(F.col("doc_id").alias("__id"), F.col("text_hash").alias("__t"), "group_no"), "groups")
    keeper = F.min(F.struct("__id", "__t")).alias("k")
    keepers = written(found.groupBy("group_no").agg(keeper), "keepers")
    on = (F.col(id_col).cast("long") == F.col("__id")) & (F.hash(F.col(text_col).cast("string")) == F.col("__t"))
    small = lambda df: F.broadcast(df) if df.count() <= BROADCAST_IDS else df
    gone = written(found.join(small(keepers), "group_no").where(F.struct("__id", "__t") != F.col("k")).select("__id", "__t").distinct(), "gone")
    rows = docs.join(small(gone), on, "left_anti")
    twice = written(found.groupBy("__id", "__t").agg(F.count("*").alias("n")).where("n > 1").select("__id", "__t").join(small(gone), ["__id", "__t"], "left_anti"), "twice")
    if twice.isEmpty():
        return rows
    others = [c for c in docs.columns if c != id_col]
    again = rows.join(small(twice), on, "left_semi").groupBy(id_col, F.hash(text_col).alias("__t")).agg(F.min(F.struct(*others)).alias("x")).select(id_col, "x.*").select(*docs.columns)
    return rows.join(small(twice), on, "left_anti").unionByName(again)


def keys_per_document(chunks: int = CHUNKS, width: int = WIDTH, errors: int = ERRORS) -> int:
    return chunks * comb(width, errors)
