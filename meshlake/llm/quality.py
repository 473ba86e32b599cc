"""Quality classifier: a Bradley-Terry ranking learned from preference pairs, with a threshold at a score quantile.

Labels say which documents are good (1) and bad (0); every (good, bad) pair is a preference.  The strength of a document is a linear
function of features of its whole text, fitted by logistic loss on feature differences of pairs.  The threshold is the quantile
of the strengths of the labelled sample that separates the labels best; strengths are mapped to 0..1 by a logistic curve that meets
``cut`` there.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import Words, slices, spans

#: Labelled rows that the fit uses at most (chosen by hash of the id), and preference pairs drawn from them.
SAMPLE_ROWS, PAIRS, CUT = 20_000, 100_000, 0.3

FEATURES = ("upper", "digits", "symbols", "shouts", "stops", "other_punctuation", "non_ascii", "white", "word_length", "log_words", "distinct_words", "equal_neighbours", "distinct_shingles", "duplicate_lines", "longest_word", "empty")
_KINDS = ("upper", "lower", "digits", "symbols", "shouts", "stops", "other", "high", "white")


def _kind_table() -> np.ndarray:
    t = np.full(256, 6, np.uint8)
    t[65:91], t[97:123], t[48:58], t[128:] = 0, 1, 2, 7
    t[[ord(c) for c in "#*$%&|<>"]], t[[ord(c) for c in "!?"]], t[[ord(c) for c in ".,;:"]] = 3, 4, 5
    t[[0x20, *range(9, 14)]] = 8
    return t


_KIND = _kind_table()


def features(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """(texts x features) for a slice of texts, from all their bytes, words, lines and five-word shingles."""
    n = len(offsets) - 1
    kinds = np.empty((n, len(_KINDS)))
    kind = _KIND[data]
    for k in range(len(_KINDS)):
        total = np.zeros(len(data) + 1, np.int64)
        np.cumsum(kind == k, out=total[1:])
        kinds[:, k] = np.diff(total[offsets])
    words = Words(data, offsets)
    w, size = words.counts.astype(float), np.maximum(np.diff(offsets), 1).astype(float)
    longest, distinct, fresh, lines_twice, equal = np.zeros(n), np.ones(n), np.ones(n), np.zeros(n), np.zeros(n)
    values, to = words.shingles()
    length = words.ends - words.starts
    starts, ends = spans(data != 10, offsets)
    line_first = np.searchsorted(starts, offsets)
    from .text import span_hashes

    lines = span_hashes(data, starts, ends)
    same = np.zeros(len(words.hashes) + 1, np.int64)
    same[2:] = np.cumsum(words.hashes[1:] == words.hashes[:-1]) if len(words.hashes) > 1 else same[2:]
    for i in range(n):
        a, b = words.first[i], words.first[i + 1]
        if a == b:
            continue
        longest[i] = length[a:b].max()
        distinct[i] = len(np.unique(words.hashes[a:b])) / (b - a)
        equal[i] = (same[b] - same[a + 1]) / (b - a)
        fresh[i] = len(np.unique(values[to[i] : to[i + 1]])) / (to[i + 1] - to[i])
        c, d = line_first[i], line_first[i + 1]
        lines_twice[i] = 1 - len(np.unique(lines[c:d])) / max(1, d - c)
    letters = np.maximum(kinds[:, 0] + kinds[:, 1] + kinds[:, 7], 1)
    columns = [
        kinds[:, 0] / letters, kinds[:, 2] / size, kinds[:, 3] / size, kinds[:, 4] / size, kinds[:, 5] / size, kinds[:, 6] / size, kinds[:, 7] / size, kinds[:, 8] / size,
        np.log1p((size - kinds[:, 8]) / np.maximum(w, 1)), np.log1p(w), np.minimum(1, distinct * np.sqrt(np.maximum(w, 1) / 200).clip(1)), equal, fresh, lines_twice, np.log1p(longest), w == 0,
    ]
    return np.stack([np.asarray(c, float) for c in columns], axis=1)


@dataclass
class Ranking:
    """Strength = weights . scaled features; score = a logistic curve of it that is ``cut`` at the threshold."""

    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    threshold: float
    quantile: float
    slope: float
    cut: float

    def expand(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -8, 8)
        return np.concatenate([z, z**2], axis=1)

    def strength(self, x: np.ndarray) -> np.ndarray:
        return self.expand(x) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        z = np.clip(self.slope * (self.strength(x) - self.threshold), -500, 500) + np.log(self.cut / (1 - self.cut))
        return 1 / (1 + np.exp(-np.clip(z, -500, 500)))


def fit_ranking(x: np.ndarray, y: np.ndarray, pairs: int = PAIRS, cut: float = CUT, seed: int = 3, ridge: float = 1e-3, rounds: int = 30) -> Ranking:
    """Newton's method on the pairwise logistic loss.  With labels of one kind only (or none) every document is good."""
    width = len(FEATURES) * 2
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    mean = x.mean(axis=0) if len(x) else np.zeros(len(FEATURES))
    scale = np.maximum(x.std(axis=0), 1e-3) if len(x) else np.ones(len(FEATURES))
    model = Ranking(mean, scale, np.zeros(width), -1.0, 0.0, 1.0, cut)
    if not len(good) or not len(bad):
        return model
    rng = np.random.default_rng(seed)
    z = model.expand(x)
    diff = z[rng.choice(good, pairs)] - z[rng.choice(bad, pairs)]
    w = np.zeros(width)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(np.clip(diff @ w, -500, 500)))  # chance that the preference is violated
        step = np.linalg.solve((diff * (p * (1 - p))[:, None]).T @ diff / pairs + ridge * np.eye(width), diff.T @ p / pairs - ridge * w)
        w = w + step * min(1.0, 5.0 / max(1e-9, float(np.abs(step).max())))
        if np.abs(step).max() < 1e-6:
            break
    model.weights = w
    s = model.strength(x)
    order = np.sort(s)
    middle = (order[1:] + order[:-1]) / 2
    # Balanced accuracy at each quantile; of the best ones the lowest, so that doubtful documents stay.
    right = np.searchsorted(np.sort(s[bad]), middle, side="left") / len(bad) + 1 - np.searchsorted(np.sort(s[good]), middle, side="left") / len(good)
    best = np.flatnonzero(right >= right.max() - 1e-12)
    model.threshold = float(middle[best[len(best) // 2]])
    model.quantile = float(np.mean(s < model.threshold))
    model.slope = 4.0 / max(1e-6, float(np.median(s[good]) - np.median(s[bad])))
    return model


def _learning_rows(labels: DataFrame, id_col: str, label_col: str, limit: int) -> DataFrame:
    """One label an id (the lower one, where they differ), of ids whose CRC-32 is no multiple of 5; at most ``limit``, by hash of the id."""
    ids = F.col(id_col).cast("string")
    rows = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isin(0, 1) & (F.crc32(ids) % 5 != 0))
    return rows.groupBy(F.col(id_col).cast("long").alias("__id")).agg(F.min(label_col).cast("int").alias("__y")).orderBy(F.xxhash64("__id"), "__id").limit(limit)


def learn(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", sample_rows: int = SAMPLE_ROWS, cut: float = CUT) -> Ranking:
    """Fits the ranking on at most ``sample_rows`` labelled documents (their features are a few MB; they alone reach the driver)."""
    chosen = F.broadcast(_learning_rows(labels, id_col, label_col, sample_rows))
    rows = docs.select(F.col(id_col).cast("long").alias("__id"), F.col(text_col).cast("string").alias("text")).join(chosen, "__id")

    def batches(it):
        for batch in it:
            for part, data, offsets in slices(batch, "text"):
                x = features(data, offsets)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(list(x), pa.list_(pa.float64()))], ["id", "y", "x"])

    got = rows.select("__id", "__y", "text").mapInArrow(batches, "id long, y int, x array<double>").toArrow()
    order = np.argsort(got.column("id").to_numpy(), kind="stable")
    x = np.array(got.column("x").to_pylist(), float).reshape(-1, len(FEATURES))[order]
    return fit_ranking(x, got.column("y").to_numpy()[order], cut=cut)


def scored(docs: DataFrame, model: Ranking, text_col: str = "text", score_col: str = "score") -> DataFrame:
    """``docs`` with a score column (0 to 1) for every row.  A null text scores as an empty one.  A column of that name is replaced."""
    keep = [c for c in docs.columns if c != score_col]
    schema = docs.select(*keep).schema.add(score_col, "double")
    where = keep.index(text_col)

    def batches(it):
        for batch in it:
            for part, data, offsets in slices(batch, batch.schema.names[where]):
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(model.score(features(data, offsets)))], [*part.schema.names, score_col])

    return docs.select(*keep).mapInArrow(batches, schema)


def keep_good(docs: DataFrame, model: Ranking, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that reach the threshold, with their columns as they were."""
    return scored(docs, model, text_col, "__score").where(F.col("__score") >= model.cut).select(*docs.columns)
