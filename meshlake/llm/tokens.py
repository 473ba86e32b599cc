"""Tokenisation with a public byte-level BPE vocabulary, each distinct piece of text tokenised once a worker.

Texts are cut where the vocabulary's pattern is sure to end a token whatever stands around: before a space that is followed by a character that is no white space, and in
Latin text between letters, digits, punctuation and white space.  Pieces are hashed together, and only new ones meet the tokenizer; one that is a single stretch of
letters, digits, punctuation or white space goes straight to its merge model.  With ``added``, the vocabulary's added tokens are ids of their own, as in the tokenizer
as loaded; nothing is cut inside one, and white space before one belongs together.
"""

from __future__ import annotations

import json
import os
import zlib
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .text import slices, span_hashes

#: Pieces, and ids of pieces, that a worker remembers before it starts anew; its arrays double up to 70 MB for these (ids: with those of one more slice).
CACHE_PIECES, CACHE_IDS = 1 << 20, 6 << 20

# Bytes that may follow a space that begins a token: printable ASCII, and first bytes of characters of which none is white space.
_SAFE = np.zeros(256, bool)
_SAFE[0x21:0x7F] = _SAFE[0xC3:0xE1] = _SAFE[0xE4:0xF5] = True

# Classes of bytes.  A Latin letter of two bytes (U+00C0 to U+017F but the signs for times and division) has LEAD and then LETTER.
_OTHER, _LETTER, _DIGIT, _PUNCT, _QUOTE, _SPACE, _WHITE, _LEAD = range(8)
_CLASS = np.zeros(256, np.uint8)
_CLASS[0x21:0x7F] = _PUNCT
_CLASS[[*range(65, 91), *range(97, 123)]] = _LETTER
_CLASS[0x30:0x3A], _CLASS[0x27], _CLASS[0x20], _CLASS[0x09:0x0E], _CLASS[0xC3:0xC6] = _DIGIT, _QUOTE, _SPACE, _WHITE, _LEAD
# Whether a token is sure to end between two classes.  A quote may begin a contraction, so it stays with letters behind it.
_ENDS = np.zeros((8, 8), bool)
for _a, _b in ((_LETTER, (_DIGIT, _PUNCT, _QUOTE, _SPACE, _WHITE)), (_DIGIT, (_LETTER, _LEAD, _PUNCT, _QUOTE, _SPACE, _WHITE)), (_PUNCT, (_LETTER, _LEAD, _DIGIT, _SPACE, _WHITE)), (_QUOTE, (_DIGIT, _SPACE, _WHITE))):
    _ENDS[_a, list(_b)] = True
_ENDS = _ENDS.ravel()
_SOLID = np.isin(np.arange(8), (_LETTER, _DIGIT, _PUNCT, _QUOTE))  # surely no white space, as a byte before
_AFTER = np.isin(np.arange(8), (_LETTER, _DIGIT, _PUNCT, _QUOTE, _LEAD))  # the same, as a byte behind
_KIND = np.array([16, 1, 2, 4, 4, 8, 8, 1], np.uint8)  # bits of a piece's bytes


def _byte_characters() -> np.ndarray:
    """The characters that stand for bytes in byte-level vocabularies: printable ones for themselves, the others from U+0100 on."""
    own = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out = np.zeros(256, np.uint32)
    out[own] = own
    rest = np.setdiff1d(np.arange(256), own)
    out[rest] = 256 + np.arange(len(rest))
    return out


_CHARACTERS = _byte_characters()


def byte_bpe() -> str:
    """The public vocabulary that the contract names; any other is a parameter of the operators."""
    from meshlake import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class _Places:
    """64-bit keys to numbers: open addressing, searched and filled in whole arrays."""

    def __init__(self, bits: int = 16):
        self.keys, self.values, self.used = np.zeros(1 << bits, np.uint64), np.full(1 << bits, -1, np.int32), 0

    def find(self, keys: np.ndarray) -> np.ndarray:
        mask = np.uint64(len(self.keys) - 1)
        slot = keys & mask
        out = np.where(self.keys[slot] == keys, self.values[slot], -1)
        todo = np.flatnonzero((self.keys[slot] != keys) & (self.values[slot] >= 0))
        while len(todo):
            slot[todo] = (slot[todo] + np.uint64(1)) & mask
            at, want = slot[todo], keys[todo]
            same = self.keys[at] == want
            out[todo[same]] = self.values[at[same]]
            todo = todo[~same & (self.values[at] >= 0)]
        return out

    def add(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Keys must be distinct and new."""
        if 2 * (self.used + len(keys)) > len(self.keys):
            old, full = self, self.values >= 0
            more = _Places((2 * (self.used + len(keys))).bit_length())
            more.add(old.keys[full], old.values[full])
            self.keys, self.values, self.used = more.keys, more.values, more.used
        mask = np.uint64(len(self.keys) - 1)
        slot, todo = keys & mask, np.arange(len(keys))
        while len(todo):
            at = slot[todo]
            free = self.values[at] < 0
            self.keys[at[free]] = keys[todo[free]]
            self.values[at[free]] = values[todo[free]]
            # Of several that met in one free slot the last has it; the others go on.
            todo = todo[self.values[at] != values[todo]]
            slot[todo] = (slot[todo] + np.uint64(1)) & mask
        self.used += len(keys)


class PieceTokenizer:
    def __init__(self, path: str, added: bool = False):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = not added
        tokens = self.tokenizer.get_added_tokens_decoder().values() if added else []
        if any(t.lstrip or t.rstrip or t.single_word or set(t.content) & set(" \t\n\v\f\r") or len(t.content.encode()) < 2 for t in tokens):
            raise ValueError("added tokens must be two bytes or more, without white space, and taken wherever they stand")
        self.contents = [t.content.encode() for t in tokens]
        self.heads = sorted({tuple(c[:2]) for c in self.contents})
        self.model = self.tokenizer.model.tokenize if self._plain(json.loads(self.tokenizer.to_str())) else None
        self.clear()

    @staticmethod
    def _plain(spec: dict) -> bool:
        """Whether a single stretch of one kind of characters is one word to the merge model, and its characters stand for its bytes."""
        pre, model = spec.get("pre_tokenizer") or {}, spec["model"]
        return (
            spec.get("normalizer") is None and pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True)
            and model.get("type") == "BPE" and not any(model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback"))
        )

    def clear(self) -> None:
        self.known = _Places()
        self.count = self.filled = 0
        self.start, self.length, self.flat = np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int32), np.zeros(1 << 16, np.uint32)

    @staticmethod
    def _fit(a: np.ndarray, n: int) -> np.ndarray:
        return a if n <= len(a) else np.concatenate([a, np.zeros(max(n, 2 * len(a)) - len(a), a.dtype)])

    def _keep(self, keys: np.ndarray, found: list[list[int]]) -> None:
        n = len(found)
        lengths = np.fromiter(map(len, found), np.int64, n)
        ids = np.fromiter(chain.from_iterable(found), np.uint32, int(lengths.sum()))
        self.start, self.length, self.flat = self._fit(self.start, self.count + n), self._fit(self.length, self.count + n), self._fit(self.flat, self.filled + len(ids))
        self.flat[self.filled : self.filled + len(ids)] = ids
        self.start[self.count : self.count + n] = self.filled + np.cumsum(lengths) - lengths
        self.length[self.count : self.count + n] = lengths
        self.known.add(keys, np.arange(self.count, self.count + n))
        self.count, self.filled = self.count + n, self.filled + len(ids)

    def _learn(self, keys: np.ndarray, data: np.ndarray, kinds: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
        simple = np.zeros(len(keys), bool)
        if self.model:
            # A space at the front belongs to what follows it.
            body = starts + ((data[starts] == 0x20) & (ends - starts > 1))
            bits = np.bitwise_or.reduceat(kinds, np.stack([body, ends], axis=1).ravel()[: 2 * len(keys) - (ends[-1] == len(kinds))])[::2]
            simple = np.isin(bits, (1, 2, 4)) | ((bits == 8) & (body == starts))
        if simple.any():
            word, text = self.model, _CHARACTERS[data].tobytes().decode("utf-32-le")
            for part in np.array_split(np.flatnonzero(simple), 1 + simple.sum() // 16384):
                self._keep(keys[part], [[t.id for t in word(text[a:b])] for a, b in zip(starts[part].tolist(), ends[part].tolist(), strict=True)])
        if not simple.all():
            raw, encode = data.tobytes(), self.tokenizer.encode_batch_fast
            for part in np.array_split(np.flatnonzero(~simple), 1 + (~simple).sum() // 8192):
                texts = [raw[a:b].decode("utf-8", "replace") for a, b in zip(starts[part].tolist(), ends[part].tolist(), strict=True)]
                self._keep(keys[part], [e.ids for e in encode(texts, add_special_tokens=False)])

    def _cuts(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(whether a piece begins at each byte, kind of each byte)."""
        n = len(data)
        kind = _CLASS[data]
        lead = np.flatnonzero(kind[:-1] == _LEAD)
        signs = (data[lead] == 0xC3) & ((data[lead + 1] & 0xDF) == 0x97)  # U+00D7 and U+00F7
        kind[lead[signs]] = _OTHER
        kind[lead[~signs] + 1] = _LETTER
        cut = np.zeros(n, bool)
        cut[:-1] = (data[:-1] == 0x20) & _SAFE[data[1:]]
        for a, b in self.heads:
            cut[np.flatnonzero((data[1:-1] == a) & (data[2:] == b))] = False
        cut[1:] |= _ENDS[kind[:-1] * np.uint8(8) + kind[1:]]
        white = np.flatnonzero(kind[1:-1] == _WHITE)  # one such character alone, between others
        cut[white[_SOLID[kind[white]] & _AFTER[kind[white + 2]]] + 2] = True
        if self.contents:
            raw = data.tobytes()
            for c in self.contents:
                at = raw.find(c)
                while at >= 0:
                    cut[at + 1 : at + len(c)] = False
                    at = raw.find(c, at + len(c))
        cut[offsets[:-1][offsets[:-1] < n]] = True
        cut[0] = True
        return cut, _KIND[kind]

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, offsets of each text's ids)."""
        n = len(data)
        if not n:
            return np.zeros(0, np.uint32), np.zeros(len(offsets), np.int64)
        cut, kinds = self._cuts(data, offsets)
        starts = np.flatnonzero(cut)
        ends = np.append(starts[1:], n)
        keys = span_hashes(data, starts, ends)
        if self.filled > CACHE_IDS:
            self.clear()
        place = self.known.find(keys)
        missing = np.flatnonzero(place < 0)
        if len(missing):
            new, first = np.unique(keys[missing], return_index=True)
            if self.count and self.count + len(new) > CACHE_PIECES:  # before the arrays double for them
                self.clear()
                missing = np.arange(len(keys))
                new, first = np.unique(keys, return_index=True)
            first = missing[first]
            order = np.argsort(first)
            self._learn(new[order], data, kinds, starts[first[order]], ends[first[order]])
            place[missing] = self.known.find(keys[missing])
        length = self.length[place]
        total = np.zeros(len(place) + 1, np.int64)
        np.cumsum(length, out=total[1:])
        ids = self.flat[np.repeat(self.start[place] - total[:-1], length) + np.arange(total[-1])]
        return ids, total[np.searchsorted(starts, offsets)]


_tokenizers: dict[tuple[str, bool], PieceTokenizer] = {}


def tokenizer(path: str, added: bool = False) -> PieceTokenizer:
    if (path, added) not in _tokenizers:
        _tokenizers[path, added] = PieceTokenizer(path, added)
    return _tokenizers[path, added]


def with_end(ids: np.ndarray, to: np.ndarray, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """The same texts, each with ``end_id`` after its ids."""
    out = np.full(len(ids) + len(to) - 1, end_id, np.uint32)
    out[np.arange(len(ids)) + np.repeat(np.arange(len(to) - 1), np.diff(to))] = ids
    return out, to + np.arange(len(to))


def token_pieces(docs: DataFrame, vocabulary: str, capacity: int, id_col: str = "doc_id", text_col: str = "text", end_id: int = 0, with_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32[, ids]) of every row: its ids and the end id, cut if they are longer than ``capacity``.

    Pieces hold ``capacity`` ids, but the first holds the remainder.  A null or empty text is the end id alone.  ids are little-endian unsigned
    32-bit numbers.  Null ids and repeated rows pass through.  Extra columns are ignored.
    """
    names = ["doc_id", "piece", "start", "length", "ids_crc32"] + ["ids"] * with_ids

    def batches(it):
        for batch in it:
            for part, data, offsets in slices(batch, "text"):
                ids, to = with_end(*tokenizer(vocabulary, added=True).encode(data, offsets), end_id)
                ids = ids.astype("<u4", copy=False)
                size = np.diff(to)
                count = -(-size // capacity)
                row = np.repeat(np.arange(len(size)), count)
                piece = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
                head = size - (count - 1) * capacity
                start = np.where(piece == 0, 0, head[row] + (piece - 1) * capacity)
                length = np.where(piece == 0, head[row], capacity)
                at = to[:-1][row] + start
                raw = memoryview(ids.tobytes())
                cut = [raw[4 * a : 4 * (a + n)] for a, n in zip(at.tolist(), length.tolist(), strict=True)]
                columns = [part.column(0).take(pa.array(row)), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array([zlib.crc32(x) for x in cut], pa.int64())]
                if with_ids:
                    columns.append(pa.array([bytes(x) for x in cut], pa.binary()))
                yield pa.RecordBatch.from_arrays(columns, names)

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(batches, schema)
