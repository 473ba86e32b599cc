"""Substring dedup: repeated paragraphs and passages are kept once and taken out of the other documents.

Two kinds of substrings are looked at, one after the other:
- paragraphs (lines) of at least ``min_words`` words: MinHash banding, tuned for recall, proposes pairs; each is confirmed by exact Jaccard similarity of five-word
  shingle sets; confirmed pairs are clustered by connected components, and all of a cluster but its first paragraph go;
- passages in what is left: word windows chosen by winnowing (the window of the least hash in every ``winnow`` neighbours) are joined across documents.  Equal runs of
  ``window + winnow - 1`` words always share one.  They are seeds only: about those that are shared, runs of ``min_run`` words are chosen by winnowing again (the least
  of every NEAR neighbours) and joined across documents, each with the NEAR - 1 words before and behind it.  A run that an earlier document (smallest id) has goes, with as
  many of those words as are the same there.  With the defaults every passage of 23 words or more that repeats word for word goes from its first word to its last; of 20
  to 22 words those that share a chosen run.

A document is known by its id and a hash of its text, so rows that share an id and differ in their text are documents of their own.
"""

from __future__ import annotations

from math import ceil, log

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .minhash import LONG, LONG_BITS, _own_class, _plane_columns, _planes, linked, numbered
from .text import SHINGLE, Words, chosen, least_of, minhash, mix, rolled, rows_of_bytes, set_hashes, slices, small_batches, written

MIN_WORDS, WINDOW, WINNOW, MIN_RUN, RECALL, ROWS = 20, 8, 16, 20, 0.995, 3
NEAR = 4
#: Rows and bytes on disk of a list that may be broadcast; beyond that documents and list are shuffled.
BROADCAST_ROWS, BROADCAST_BYTES = 1_000_000, 1 << 26
DOC = ["id", "t"]


def bands_for(recall: float, similarity: float, rows: int = ROWS) -> int:
    """The least number of bands of ``rows`` MinHash values with which a pair of this similarity collides with this chance."""
    return ceil(log(1 - recall) / log(1 - similarity**rows))


def _small(df: DataFrame) -> DataFrame:
    """A written table, to be broadcast if its size allows."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return F.broadcast(df) if size <= BROADCAST_BYTES and df.count() <= BROADCAST_ROWS else df


def keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, t, text) of the rows that have an id and a text."""
    text = F.col(text_col).cast("string")
    return docs.where(F.col(id_col).isNotNull() & text.isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.hash(text).alias("t"), text.alias("text"))


class Lines:
    """Lines of a slice of texts: document and number of each, and the range of its words."""

    def __init__(self, words: Words):
        data, offsets = words.data, words.offsets
        after = np.flatnonzero(data == 10) + 1
        begins = np.sort(np.concatenate([offsets[:-1][np.diff(offsets) > 0], after[~np.isin(after, offsets)]]))
        self.doc = np.searchsorted(offsets, begins, side="right") - 1
        self.number = np.arange(len(begins)) - np.searchsorted(self.doc, np.arange(len(offsets)))[self.doc]
        self.first = np.append(np.searchsorted(words.starts, begins), len(words.starts))

    def of_words(self, n: int) -> np.ndarray:
        """The line of each of n words."""
        return np.repeat(np.arange(len(self.doc)), np.diff(self.first)) if len(self.doc) else np.zeros(n, np.int64)


def line_signatures(rows: DataFrame, symbols: int, min_words: int) -> DataFrame:
    """(id, t, line, n, h1, h2, sig): lines of at least ``min_words`` words, which must be SHINGLE at least."""
    min_words = max(min_words, SHINGLE)

    def batches(it):
        for batch in it:
            for part, data, offsets in slices(batch, "text"):
                words = Words(data, offsets, lower=True)
                lines = Lines(words)
                keep = np.flatnonzero(np.diff(lines.first) >= min_words)
                place, to = chosen(np.diff(lines.first)[keep], lines.first[keep], SHINGLE)
                values = rolled(words.hashes, SHINGLE)[place]
                n, h1, h2 = set_hashes(values, to)
                doc = pa.array(lines.doc[keep])
                yield pa.RecordBatch.from_arrays(
                    [part.column(0).take(doc), part.column(1).take(doc), pa.array(lines.number[keep], pa.int64()), pa.array(n, pa.int64()), pa.array(h1.view(np.int64)), pa.array(h2.view(np.int64)), rows_of_bytes(minhash(values, to, symbols))],
                    ["id", "t", "line", "n", "h1", "h2", "sig"],
                )

    return rows.mapInArrow(batches, "id long, t int, line long, n long, h1 long, h2 long, sig binary")


def _with_lines(rows: DataFrame, wanted: DataFrame, how: str = "inner") -> DataFrame:
    """(id, t, text, wanted) where wanted lists structs of a document: by broadcast of a small table, else by shuffle."""
    return rows.join(_small(written(wanted, "wanted")), DOC, how).select("id", "t", "text", "wanted")


def _wanted_lines(batch: pa.RecordBatch) -> tuple[pa.Array, pa.Array]:
    """(row, struct) of all lists of a batch."""
    lists = batch.column(batch.schema.get_field_index("wanted"))
    return pa.array(np.repeat(np.arange(batch.num_rows), lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))), lists.flatten()


def _line_values(rows: DataFrame, reps: DataFrame, ids: DataFrame, emit, schema: str) -> DataFrame:
    """emit(class table, shingle values, borders) for the first lines of the classes ``ids``."""
    at = reps.join(ids, "id", "left_semi").select("first.*", "id", "n", "h1", "h2").select(F.col("id").alias("class"), F.col("first_id").alias("id"), "t", "line", "n", "h1", "h2")
    lists = at.groupBy(*DOC).agg(F.collect_list(F.struct(F.col("class").alias("id"), "n", "h1", "h2", "line")).alias("wanted"))

    def batches(it):
        for batch in it:
            for part, data, offsets in slices(batch, "text"):
                row, want = _wanted_lines(part)
                words = Words(data, offsets, lower=True)
                lines = Lines(words)
                number = want.field("line").to_numpy(zero_copy_only=False)
                line = np.searchsorted(lines.doc, row.to_numpy()) + number
                place, to = chosen(np.diff(lines.first)[line], lines.first[line], SHINGLE)
                yield emit(pa.RecordBatch.from_arrays([want.field(k) for k in ("id", "n", "h1", "h2")], ["id", "n", "h1", "h2"]), rolled(words.hashes, SHINGLE)[place], to)

    return _with_lines(rows, lists).mapInArrow(batches, schema)


def repeated_lines(rows: DataFrame, percent: int = 75, min_words: int = MIN_WORDS, recall: float = RECALL, width: int = ROWS) -> DataFrame:
    """(id, t, line): the lines of ``rows`` (id, t, text) to remove: of each cluster all but the first by id."""
    bands = bands_for(recall, percent / 100, width)
    lines = written(line_signatures(rows, bands * width, min_words), "lines")
    first = F.min(F.struct(F.col("id").alias("first_id"), "t", "line")).alias("first")
    reps = lines.groupBy("n", "h1", "h2").agg(first, F.count("*").alias("members"), F.first("sig").alias("sig"))
    reps = numbered(reps)

    def sets(classes, values, to):
        full, _ = _own_class(classes, values, to)
        return pa.RecordBatch.from_arrays([classes.column(0).take(pa.array(full)), pa.array([np.unique(values[to[g] : to[g + 1]]).tobytes() for g in full], pa.binary())], ["id", "own"])

    names = _plane_columns(LONG, LONG_BITS)

    def traits(classes, values, to):
        own, n = _own_class(classes, values, to)
        sig = minhash(values, to, LONG, seed=13)[own]
        return pa.RecordBatch.from_arrays([classes.column(0).take(pa.array(own)), pa.array(n[own], pa.int64()), *_planes(sig, LONG_BITS)], ["id", "n", *names])

    labels = linked(
        reps, lambda ids: _line_values(rows, reps, ids, sets, "id long, own binary"), lambda ids: _line_values(rows, reps, ids, traits, "id long, n long, " + ", ".join(f"{c} long" for c in names)),
        percent, bands, width, 0,
    )
    classes = reps.select("n", "h1", "h2", "id", "first", "members").join(labels.withColumnRenamed("node", "id"), "id", "left").where("members > 1 or component is not null")
    classes = written(classes.select("n", "h1", "h2", "first", F.coalesce("component", "id").alias("c")), "classes")
    keepers = classes.groupBy("c").agg(F.min("first").alias("keeper"))
    gone = lines.select("id", "t", "line", "n", "h1", "h2").join(_small(written(classes.join(keepers, "c").select("n", "h1", "h2", "keeper"), "keepers")), ["n", "h1", "h2"])
    return gone.where(F.struct(F.col("id").alias("first_id"), "t", "line") != F.col("keeper")).select("id", "t", "line").distinct()


class Stretches:
    """Stretches of words of a slice of texts, without the lines to leave out: none crosses such a line or the end of a text."""

    def __init__(self, words: Words, batch: pa.RecordBatch):
        n = len(words.starts)
        self.doc = np.repeat(np.arange(len(words.counts)), words.counts)
        alive = np.ones(n, bool)
        row, gone = _wanted_lines(batch)
        if len(row):
            lines = Lines(words)
            line = np.searchsorted(lines.doc, row.to_numpy()) + gone.field("line").to_numpy(zero_copy_only=False)
            step = np.zeros(n + 1, np.int64)
            np.add.at(step, lines.first[line], 1)
            np.add.at(step, lines.first[line + 1], -1)
            alive = np.cumsum(step[:-1]) == 0
        new = alive.copy()
        new[1:] &= ~alive[:-1] | (self.doc[1:] != self.doc[:-1])
        self.starts = np.flatnonzero(new)
        total = np.append(0, np.cumsum(alive))
        self.counts = np.diff(np.append(total[self.starts], total[-1]))


def _placed(values: np.ndarray, doc: np.ndarray, at: np.ndarray, part: pa.RecordBatch) -> pa.RecordBatch:
    """A row for each different value of a document: the value, the document, and its places."""
    order = np.lexsort((at, values, doc))
    values, doc, at = values[order], doc[order], at[order]
    first = np.flatnonzero(np.append(True, (values[1:] != values[:-1]) | (doc[1:] != doc[:-1]))[: len(values)])
    places = pa.ListArray.from_arrays(pa.array(np.append(first, len(at)), pa.int32()), pa.array(at, pa.int32()))
    take = pa.array(doc[first])
    return pa.RecordBatch.from_arrays([pa.array(values[first].view(np.int64)), part.column(0).take(take), part.column(1).take(take), places], ["h", "id", "t", "at"])


def anchors(rows: DataFrame, window: int = WINDOW, winnow: int = WINNOW) -> DataFrame:
    """(h, id, t, at): chosen windows of each document of (id, t, text, wanted), once each, with the places of their first words."""

    def batches(it):
        for batch in it:
            for part, data, offsets in slices(batch, "text"):
                words = Words(data, offsets, lower=True)
                stretches = Stretches(words, part)
                place, to = chosen(stretches.counts, stretches.starts, window)
                values = mix(rolled(words.hashes, window)[place] ^ np.uint64(0xA5A5A5A5))
                pick = least_of(values, to, winnow)
                doc = stretches.doc[place[pick]]
                yield _placed(values[pick], doc, place[pick] - words.first[doc], part)

    return rows.mapInArrow(batches, "h long, id long, t int, at array<int>")


_FLANK = [f"{side}{k}" for side in "lr" for k in range(1, NEAR)]


def grams(rows: DataFrame, window: int = WINDOW, winnow: int = WINNOW, width: int = MIN_RUN) -> DataFrame:
    """(h, id, t, at, l1, .., r1, ..): chosen runs of ``width`` words about the anchors ``spots`` of each document of (id, t, text, wanted, spots), with hashes of the words
    before (l1 is the nearest) and behind; 0 where the stretch ends.

    A run inside a passage of window + winnow - 1 words or more has winnow neighbouring windows of the passage about it, and one of them is an anchor wherever
    the passage stands: the run begins at most max(winnow, own) - 1 before that anchor and winnow - own behind it, where own is the number of its windows.
    """
    own = width - window + 1
    before, behind = max(winnow, own) - 1, max(0, winnow - own)

    def batches(it):
        for batch in it:
            for part, data, offsets in slices(batch, "text"):
                words = Words(data, offsets, lower=True)
                stretches = Stretches(words, part)
                place, to = chosen(stretches.counts, stretches.starts, width)
                values = rolled(words.hashes, width)[place]
                pick = least_of(values, to, NEAR)
                lists = part.column(part.schema.get_field_index("spots"))
                spot = lists.flatten().to_numpy(zero_copy_only=False) + np.repeat(words.first[:-1], lists.value_lengths().to_numpy(zero_copy_only=False))
                reach = np.zeros(len(words.starts) + 1, np.int64)
                np.add.at(reach, np.maximum(spot - before, 0), 1)
                np.add.at(reach, np.minimum(spot + behind + 1, len(words.starts)), -1)
                pick = pick[np.cumsum(reach)[place[pick]] > 0]
                at = place[pick]
                stretch = np.searchsorted(stretches.starts, at, side="right") - 1
                low = (words.hashes >> np.uint64(32)).astype(np.uint32).view(np.int32)
                low = np.where(low == 0, np.int32(1), low)
                sides = []
                for side in (-1, 1):
                    for k in range(1, NEAR):
                        near = at - k if side < 0 else at + width - 1 + k
                        there = (near >= stretches.starts[stretch]) & (near < stretches.starts[stretch] + stretches.counts[stretch])
                        sides.append(pa.array(np.where(there, low[np.clip(near, 0, max(0, len(low) - 1))], 0) if len(low) else np.zeros(0, np.int32), pa.int32()))
                doc = stretches.doc[at]
                take = pa.array(doc)
                yield pa.RecordBatch.from_arrays([pa.array(values[pick].view(np.int64)), part.column(0).take(take), part.column(1).take(take), pa.array(at - words.first[doc], pa.int32()), *sides], ["h", "id", "t", "at", *_FLANK])

    return rows.mapInArrow(batches, "h long, id long, t int, at int, " + ", ".join(f"{c} int" for c in _FLANK))


def _shared(rows: DataFrame) -> DataFrame:
    """(h, owner): values that several documents have, and the first of these."""
    ends = rows.groupBy("h").agg(F.min("id").alias("owner"), F.max("id").alias("last"), F.min("t").alias("t0"), F.max("t").alias("t1"))
    return ends.where("owner < last or t0 < t1").select("h", "owner")


def repeated_passages(rows: DataFrame, window: int = WINDOW, winnow: int = WINNOW, min_run: int = MIN_RUN) -> DataFrame:
    """(id, t, first, after): runs of words, by place in the document, that earlier documents of ``rows`` (id, t, text, wanted) have too."""
    min_run = max(min_run, window)
    all_ = written(anchors(rows, window, winnow), "anchors", "zstd")
    shared = written(_shared(all_), "shared")
    spots = all_.join(_small(shared.select("h")), "h").groupBy(*DOC).agg(F.flatten(F.collect_list("at")).alias("spots"))
    near = rows.join(_small(written(spots, "spots")), DOC).select("id", "t", "text", "wanted", "spots")
    all_ = written(grams(near, window, winnow, min_run), "grams", "zstd")
    hit = written(all_.join(_small(written(_shared(all_), "shared")), "h"), "hits", "zstd")
    # The owner's first occurrence: what is about it there.
    owners = hit.where("id = owner").groupBy("h").agg(F.min(F.struct("t", "at", *_FLANK)).alias("o"))
    met = hit.join(_small(written(owners, "owners")), "h").where("id > owner or t > o.t")
    same = lambda side: sum((F.when(F.expr(" and ".join(f"{side}{j} <> 0 and {side}{j} = o.{side}{j}" for j in range(1, k + 1))), 1).otherwise(0) for k in range(1, NEAR)), F.lit(0))
    runs = met.select(*DOC, (F.col("at") - same("l")).alias("first"), (F.col("at") + min_run + same("r")).alias("after"))
    by = W.partitionBy(*DOC).orderBy("first", "after")
    runs = runs.withColumn("new", F.coalesce((F.col("first") > F.max("after").over(by.rowsBetween(W.unboundedPreceding, -1))).cast("int"), F.lit(1)))
    runs = runs.withColumn("run", F.sum("new").over(by.rowsBetween(W.unboundedPreceding, 0)))
    return runs.groupBy(*DOC, "run").agg(F.min("first").alias("first"), F.max("after").alias("after")).select(*DOC, "first", "after")


def cut(text: str, lines: set[int], runs: list[tuple[int, int]]) -> tuple[str, list[int], int]:
    """(text without these lines and runs of words, byte spans taken out as start, end, ..., words taken out)."""
    raw = text.encode()
    data = np.frombuffer(raw, np.uint8)
    words = Words(data, np.array([0, len(data)]), hashes=False)
    gone = np.zeros(len(data) + 1, np.int8)
    if lines:
        ends = np.append(np.flatnonzero(data == 10), len(data))
        starts = np.append(0, ends[:-1] + 1)
        for i in lines:
            if i < len(starts):
                gone[starts[i] : min(ends[i] + 1, len(data))] = 1
    for a, b in runs:
        b = min(b, len(words.starts))
        if a < b:
            end = words.ends[b - 1]
            gone[words.starts[a] : end + (end < len(data) and data[end] == 32)] = 1
    edge = np.diff(np.concatenate([[0], gone[:-1], [0]]))
    lost = int(gone[words.starts].sum()) if len(words.starts) else 0
    return data[gone[:-1] == 0].tobytes().decode(), np.stack([np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)], axis=1).ravel().tolist(), lost


def dedup_substrings(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 75, min_words: int = MIN_WORDS, recall: float = RECALL, window: int = WINDOW, winnow: int = WINNOW, min_run: int = MIN_RUN) -> DataFrame:
    """``docs`` with all its rows and columns, repeated paragraphs and passages cut out of the text, and removed_words (long) and removed_spans (array of byte
    starts and ends in the old text).  Columns of these names are replaced.

    A null text stays null; rows with a null id, and texts that hold nothing repeated, stay as they are.  Rows that share id and text are one document and are cut alike;
    rows that share an id only are documents of their own.  What repeats within one document only is cut where whole paragraphs do.  Ids may be any longs and texts have any
    number of lines.  An empty table gives an empty result.
    """
    small_batches(docs.sparkSession)
    names = [c for c in docs.columns if c not in ("removed_words", "removed_spans")]
    rows = keyed(docs, id_col, text_col)
    lines = written(repeated_lines(rows, percent, min_words, recall), "gone")
    left = _with_lines(rows, lines.groupBy(*DOC).agg(F.collect_list(F.struct("line")).alias("wanted")), "left")
    runs = repeated_passages(left, window, winnow, min_run).select(*DOC, F.col("first").cast("long").alias("a"), F.col("after").cast("long").alias("b"))
    spans = lines.select(*DOC, F.col("line").alias("a"), F.lit(-1).cast("long").alias("b")).unionAll(runs)
    by_id = spans.groupBy(*DOC).agg(F.collect_list("a").alias("__a"), F.collect_list("b").alias("__b")).withColumnsRenamed({"id": "__id", "t": "__t"})
    text = F.col(text_col).cast("string")
    joined = docs.select(*names).join(_small(written(by_id, "spans")), (F.col(id_col).cast("long") == F.col("__id")) & (F.hash(text) == F.col("__t")), "left").drop("__id", "__t")
    where = names.index(text_col)

    def batches(it):
        for batch in it:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                a, b = part.column(len(names)).to_pylist(), part.column(len(names) + 1).to_pylist()
                texts = part.column(where).cast(pa.string())
                new, spans_, lost = texts.to_pylist() if any(a) else texts, [[]] * len(a), [0] * len(a)
                for i, (x, y) in enumerate(zip(a, b, strict=True)):
                    if x and new[i] is not None:
                        pairs = list(zip(x, y, strict=True))
                        new[i], spans_[i], lost[i] = cut(new[i], {p for p, q in pairs if q < 0}, [(p, q) for p, q in pairs if q >= 0])
                columns = [*part.columns[: len(names)], pa.array(lost, pa.int64()), pa.array(spans_, pa.list_(pa.int64()))]
                columns[where] = pa.array(new, pa.string())
                yield pa.RecordBatch.from_arrays(columns, [*names, "removed_words", "removed_spans"])

    schema = docs.select(*names).schema.add("removed_words", "long").add("removed_spans", T.ArrayType(T.LongType()))
    return joined.mapInArrow(batches, schema)
