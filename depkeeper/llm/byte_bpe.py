"""Byte-level BPE encoding and decoding in numpy.

A text is cut by the vocabulary's pattern; words that a task has not met before
are encoded together. They are dealt into matrices by their length in bytes, one
row a word. Each round finds every row's leftmost pair of least rank, merges it,
closes the gap and looks up the ranks of the two pairs that changed in a hash
table; rows without a pair left leave the matrix. All rows of a matrix stay
equally long, so none is padded. Words longer than ``LONG_WORD`` bytes are merged
one by one with a heap, which gives the same ids.

Defined results: a null text counts as empty and has no tokens; strings of
special tokens are ordinary text; an empty table gives an empty result; rows are
encoded one by one, whatever repeats; columns other than id and text are not read.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import giving_back, text_chunks

#: Longer words are merged with a heap.
LONG_WORD = 1024
#: Words that a task remembers; beyond that it starts anew.
REMEMBERED = 100_000
#: Bytes of text whose words are met at a time.
ENCODED_BYTES = 1 << 20
_NONE = np.int32(2**31 - 1)
_EMPTY = np.int64(-1)
_SPREAD = np.uint64(0x9E3779B97F4A7C15)


@dataclass
class Vocabulary:
    """What the executors get: the pattern, the tokens' bytes and the hash table from a pair of ids to the id they merge into. A few MB, whatever the corpus."""

    pattern: str
    token_bytes: np.ndarray
    token_start: np.ndarray
    byte_id: np.ndarray
    keys: np.ndarray
    merged: np.ndarray
    shift: int

    @classmethod
    def read(cls, path: str, pattern: str) -> Vocabulary:
        """From a file of ranks: a base64 token and its rank a line. Ranks are ids, from 0 without gaps."""
        with open(path, "rb") as f:
            ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}
        return cls.of(ranks, pattern)

    @classmethod
    def of(cls, ranks: dict[bytes, int], pattern: str) -> Vocabulary:
        tokens = sorted(ranks, key=ranks.get)
        if [ranks[t] for t in tokens] != list(range(len(tokens))) or any(bytes([b]) not in ranks for b in range(256)):
            raise ValueError("ranks must run from 0 without gaps and hold every single byte")
        start = np.concatenate([[0], np.cumsum([len(t) for t in tokens])])
        pairs = [(ranks[t[:i]], ranks[t[i:]], ranks[t]) for t in tokens for i in range(1, len(t)) if t[:i] in ranks and t[i:] in ranks]
        a, b, to = np.array(pairs, "i8").reshape(-1, 3).T
        bits = max(4, int(2 * max(len(pairs), 1) - 1).bit_length())
        keys, merged = np.full(1 << bits, _EMPTY), np.full(1 << bits, _NONE)
        left, slot = (a << 32) | b, cls._slot((a << 32) | b, 64 - bits)
        while len(left):  # those whose slot is taken try the next one
            free = keys[slot] == _EMPTY
            first = np.zeros(len(left), bool)
            first[np.unique(slot, return_index=True)[1]] = True
            put = free & first
            keys[slot[put]], merged[slot[put]] = left[put], to[put]
            left, to, slot = left[~put], to[~put], (slot[~put] + 1) & (len(keys) - 1)
        return cls(pattern, np.frombuffer(b"".join(tokens), "u1"), start, np.array([ranks[bytes([i])] for i in range(256)], "i4"), keys, merged, 64 - bits)

    @staticmethod
    def _slot(key: np.ndarray, shift: int) -> np.ndarray:
        return ((key.astype("u8") * _SPREAD) >> np.uint64(shift)).astype("i8")

    def merge_of(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The id that each pair merges into, which is its rank; the largest int where it does not merge."""
        key = (a.astype("i8") << 32) | b
        slot = self._slot(key, self.shift)
        at = self.keys[slot]
        out = self.merged[slot]
        out[at != key] = _NONE
        open_ = np.flatnonzero((at != key) & (at != _EMPTY))
        while len(open_):
            slot[open_] = (slot[open_] + 1) & (len(self.keys) - 1)
            at = self.keys[slot[open_]]
            hit = at == key[open_]
            out[open_[hit]] = self.merged[slot[open_[hit]]]
            open_ = open_[~hit & (at != _EMPTY)]
        return out

    def encode_words(self, words: list[bytes]) -> list[np.ndarray]:
        """The ids of each word."""
        out: list[np.ndarray] = [np.zeros(0, "i4")] * len(words)
        size = np.array([len(w) for w in words], "i8")
        for n in np.unique(size):
            rows = np.flatnonzero(size == n)
            if n > LONG_WORD:
                for r in rows:
                    out[r] = self._merge_long(words[r])
                continue
            if n == 0:
                continue
            step = max(1, (1 << 22) // int(n))
            for k in range(0, len(rows), step):
                self._merge_equal(np.frombuffer(b"".join(words[r] for r in rows[k : k + step]), "u1").reshape(-1, n), rows[k : k + step], out)
        return out

    def _merge_equal(self, data: np.ndarray, rows: np.ndarray, out: list[np.ndarray]) -> None:
        ids = self.byte_id[data]
        rank = self.merge_of(ids[:, :-1].ravel(), ids[:, 1:].ravel()).reshape(len(ids), -1)
        while ids.shape[1] > 1:
            at = rank.argmin(1)
            best = rank[np.arange(len(rank)), at]
            more = best != _NONE
            if not more.all():
                for r, done in zip(rows[~more], ids[~more], strict=True):
                    out[r] = done
                rows, ids, rank, at, best = rows[more], ids[more], rank[more], at[more], best[more]
                if not len(rows):
                    return
            n, width = ids.shape
            every, column = np.arange(n), np.arange(width - 1)
            stay = column + (column > at[:, None])
            ids = np.take_along_axis(ids, stay, 1)
            ids[every, at] = best
            if width == 2:
                break
            rank = np.take_along_axis(rank, stay[:, :-1] + (stay[:, :-1] == at[:, None]), 1)
            for ok, place in ((at > 0, at - 1), (at < width - 2, at)):
                r, c = every[ok], place[ok]
                rank[r, c] = self.merge_of(ids[r, c], ids[r, c + 1])
        for r, done in zip(rows, ids, strict=True):
            out[r] = done

    def _merge_long(self, word: bytes) -> np.ndarray:
        ids = self.byte_id[np.frombuffer(word, "u1")]
        first = self.merge_of(ids[:-1], ids[1:])
        ids, n = ids.tolist(), len(ids)
        after, before, version = [*range(1, n), -1], [*range(-1, n - 1)], [0] * n
        heap = [(int(r), i, 0) for i, r in enumerate(first) if r != _NONE]
        heapq.heapify(heap)
        alive = [True] * n
        while heap:
            rank, i, seen = heapq.heappop(heap)
            if not alive[i] or seen != version[i]:
                continue
            j = after[i]
            ids[i], alive[j], after[i] = rank, False, after[j]
            if after[j] >= 0:
                before[after[j]] = i
            for k in (before[i], i):
                if k >= 0:
                    version[k] += 1
                    if after[k] >= 0 and (r := int(self.merge_of(np.array([ids[k]]), np.array([ids[after[k]]]))[0])) != _NONE:
                        heapq.heappush(heap, (r, k, version[k]))
        return np.array([x for x, on in zip(ids, alive, strict=True) if on], "i4")

    def decode(self, ids: np.ndarray, row_start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bytes of the tokens, and where each row's begin."""
        size = (self.token_start[1:] - self.token_start[:-1])[ids]
        end = np.concatenate([[0], np.cumsum(size)])
        return _gather(self.token_bytes, self.token_start[ids], size), end[row_start]


def _gather(flat: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The given ranges of ``flat``, one after the other."""
    end = np.cumsum(size)
    total = int(end[-1]) if len(end) else 0
    return flat[np.repeat(start - (end - size), size) + np.arange(total)]


class Encoder:
    """Encodes texts and remembers the words it has met."""

    def __init__(self, vocabulary: Vocabulary):
        self.v, self.cut = vocabulary, regex.compile(vocabulary.pattern).findall
        self._forget()

    def _forget(self) -> None:
        self.at: dict[str, int] = {}
        self.start, self.size, self.flat = np.zeros(0, "i8"), np.zeros(0, "i8"), np.zeros(0, "i4")

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after the other, and where each text's begin (one entry more than texts)."""
        words: list[str] = []
        ends = [0]
        for t in texts:
            words += self.cut(t)
            ends.append(len(words))
        if len(self.at) > REMEMBERED:
            self._forget()
        if new := list(set(words).difference(self.at)):
            ids = self.v.encode_words([w.encode() for w in new])
            size = np.array([len(x) for x in ids], "i8")
            self.at.update(zip(new, range(len(self.at), len(self.at) + len(new)), strict=True))
            self.start = np.concatenate([self.start, len(self.flat) + np.cumsum(size) - size])
            self.size, self.flat = np.concatenate([self.size, size]), np.concatenate([self.flat, *ids])
        which = np.fromiter(map(self.at.__getitem__, words), "i8", len(words))
        size = self.size[which]
        total = np.concatenate([[0], np.cumsum(size)])
        return _gather(self.flat, self.start[which], size), total[ends]


def _vocabulary(spark: SparkSession, vocabulary: Vocabulary):
    return spark.sparkContext.broadcast(vars(vocabulary))


def _texts(data: np.ndarray, offsets: np.ndarray) -> list[str]:
    raw = data.tobytes()
    return [raw[a:b].decode() for a, b in zip(offsets[:-1], offsets[1:], strict=True)]


def encode(docs: DataFrame, vocabulary: Vocabulary, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, columns to keep, n_tokens, ids array<int>) of every row. A kept column called like one of the others gets underscores until its name is free."""
    shared = _vocabulary(docs.sparkSession, vocabulary)
    taken = {"doc_id", "n_tokens", "ids"}
    kept = []
    for c in keep:
        name = c
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        kept.append(F.col(c).alias(name))
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), *kept, F.col(text_col))
    schema = T.StructType([*docs.schema.fields[:-1], T.StructField("n_tokens", T.LongType()), T.StructField("ids", T.ArrayType(T.IntegerType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(Vocabulary(**shared.value))
        for batch in batches:
            for a, b, data, offsets in text_chunks(batch.column(batch.num_columns - 1), ENCODED_BYTES):
                ids, start = encoder.encode(_texts(data, offsets))
                cols = [c.slice(a, b - a) for c in batch.columns[:-1]]
                yield pa.RecordBatch.from_arrays([*cols, pa.array(np.diff(start)), pa.ListArray.from_arrays(pa.array(start.astype("i4")), pa.array(ids))], schema.names)

    return docs.mapInArrow(giving_back(run), schema)


def decode(encoded: DataFrame, vocabulary: Vocabulary, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(doc_id, data binary): the bytes that the ids stand for; null ids give no bytes."""
    shared = _vocabulary(encoded.sparkSession, vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = Vocabulary(**shared.value)
        for batch in batches:
            lists = batch.column(1)
            n = pa.compute.fill_null(pa.compute.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
            data, start = v.decode(lists.flatten().to_numpy(zero_copy_only=False).astype("i8"), np.concatenate([[0], np.cumsum(n)]).astype("i8"))
            raw = data.tobytes()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([raw[a:b] for a, b in zip(start[:-1], start[1:], strict=True)], pa.binary())], ["doc_id", "data"])

    return encoded.select(F.col(id_col).cast("long"), F.col(ids_col)).mapInArrow(giving_back(run), "doc_id long, data binary")


def token_counts(docs: DataFrame, vocabulary: Vocabulary, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens) of every row."""
    shared = _vocabulary(docs.sparkSession, vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(Vocabulary(**shared.value))
        for batch in batches:
            for a, b, data, offsets in text_chunks(batch.column(1), ENCODED_BYTES):
                _, start = encoder.encode(_texts(data, offsets))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(np.diff(start))], ["doc_id", "n_tokens"])

    return docs.select(F.col(id_col).cast("long"), F.col(text_col)).mapInArrow(giving_back(run), "doc_id long, n_tokens long")


def round_trip(docs: DataFrame, vocabulary: Vocabulary, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256): every text encoded, and its ids decoded again."""
    shared = _vocabulary(docs.sparkSession, vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(Vocabulary(**shared.value))
        hexes = lambda raw, start, width: pa.array([hashlib.sha256(raw[a * width : b * width]).hexdigest() for a, b in zip(start[:-1], start[1:], strict=True)], pa.string())
        for batch in batches:
            for a, b, data, offsets in text_chunks(batch.column(1), ENCODED_BYTES):
                ids, start = encoder.encode(_texts(data, offsets))
                back, at = encoder.v.decode(ids, start)
                cols = [batch.column(0).slice(a, b - a), pa.array(np.diff(start)), hexes(ids.astype("<u4").tobytes(), start, 4), hexes(back.tobytes(), at, 1)]
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col(id_col).cast("long"), F.col(text_col)).mapInArrow(giving_back(run), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
