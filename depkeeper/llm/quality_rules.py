"""Repetition coverage: which share of a document's characters repeats.

Rolling hashes of n-grams of words and hashes of lines, all in numpy over chunks
of whole texts, measure the characters inside n-grams and lines that occur more
than once in their document. A document is rejected when one of the shares is
over its limit, or when symbols are too many for its words.

Defined results: a null text counts as empty (no words, rejected as too short);
an empty table gives an empty result; repeated rows and ids are judged row by
row; columns other than id and text are not read; texts of any length are judged
whole (work arrays take about 60 bytes for each byte of the longest text).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import RollingHash, giving_back, mix64, spare_name, sums, text_chunks

#: Bytes of text that are judged at a time; a longer text is judged alone.
JUDGED_BYTES = 1 << 18

SCHEMA = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, dup_line_chars double, coverage array<double>"


@dataclass(frozen=True)
class RepetitionLimits:
    """The largest share that passes: characters inside repeated n-grams by n, and inside repeated lines; symbols a word."""

    ngrams: dict[int, float] = field(default_factory=lambda: {5: 0.30, 6: 0.28, 8: 0.25, 10: 0.22})
    line_chars: float = 0.30
    symbols_per_word: float = 0.20
    min_words: int = 20
    repeat_window: int = 8
    repeat_percent: int = 30


def _flags() -> tuple[np.ndarray, np.ndarray]:
    space, symbol = np.zeros(256, bool), np.zeros(256, bool)
    space[[0x20, *range(0x09, 0x0E)]] = True
    symbol[list(b"#*$%&|<>")] = True
    return space, symbol


def words_of(data: np.ndarray, offsets: np.ndarray, space: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words of all texts; no word spans two texts."""
    solid = ~space[data]
    first = np.ones(len(data) + 1, bool)
    first[1:-1] = ~solid[:-1]
    first[offsets] = True
    starts = np.flatnonzero(solid & first[:-1])
    ends = np.flatnonzero(solid & np.append(first[1:-1] | ~solid[1:], True)) + 1 if len(data) else starts
    return starts, ends


def _inside_repeats(word_hash: np.ndarray, doc: np.ndarray, n: int) -> np.ndarray:
    """Marks the words inside n-grams of words that occur twice or more in their text."""
    inside = np.zeros(len(word_hash), bool)
    m = len(word_hash) - n + 1
    if m <= 0:
        return inside
    h = np.zeros(m, "u8")
    for j in range(n):
        h = h * np.uint64(0xD6E8FEB86659FD93) + word_hash[j : j + m]
    whole = np.flatnonzero(doc[:m] == doc[n - 1 :])
    key = mix64(h[whole]) ^ mix64(doc[whole].astype("u8") + np.uint64(1))
    order = np.argsort(key, kind="stable")
    same = key[order][1:] == key[order][:-1]
    twice = np.zeros(len(key), bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    step = np.zeros(len(word_hash) + 1, "i4")
    at = whole[twice]
    step[at] += 1
    np.subtract.at(step, at + n, 1)
    return np.cumsum(step[:-1]) > 0


def measure(data: np.ndarray, offsets: np.ndarray, limits: RepetitionLimits) -> dict[str, np.ndarray]:
    """The measures of every text of a chunk, by name."""
    space, symbol = _flags()
    rows = len(offsets) - 1
    hashes = RollingHash(data)
    starts, ends = words_of(data, offsets, space)
    doc = np.searchsorted(offsets, starts, "right") - 1
    word_hash = hashes.ranges(starts, ends)
    letters = np.zeros(len(data) + 1, "i8")
    np.cumsum((data & 0xC0) != 0x80, out=letters[1:])
    chars = letters[ends] - letters[starts]
    per_doc = lambda weight: np.bincount(doc, weight, rows).astype("i8") if len(doc) else np.zeros(rows, "i8")
    n_words, word_chars = np.bincount(doc, minlength=rows).astype("i8"), per_doc(chars)
    n_symbols = sums(symbol[data], offsets)

    cut = np.unique(np.concatenate([offsets, np.flatnonzero(data == 10) + 1])) if len(data) else np.zeros(0, "i8")
    dup_lines, dup_line_chars = np.zeros(rows, "i8"), np.zeros(rows, "i8")
    if len(cut) > 1:
        begin, end = cut[:-1], cut[1:]
        stop = end - (data[end - 1] == 10)
        filled = np.searchsorted(starts, end) > np.searchsorted(starts, begin)
        begin, stop = begin[filled], stop[filled]
        owner = np.searchsorted(offsets, begin, "right") - 1
        key = hashes.ranges(begin, stop) ^ mix64(owner.astype("u8") + np.uint64(7))
        order = np.argsort(key, kind="stable")
        later = order[1:][key[order][1:] == key[order][:-1]]
        dup_lines = np.bincount(owner[later], minlength=rows).astype("i8")
        total = np.concatenate([[0], np.cumsum(chars)])
        held = total[np.searchsorted(starts, stop[later])] - total[np.searchsorted(starts, begin[later])]
        dup_line_chars = np.bincount(owner[later], held, rows).astype("i8")

    base = _inside_repeats(word_hash, doc, limits.repeat_window)
    n_repeat = per_doc(base)
    all_chars = np.maximum(word_chars, 1)
    coverage = {n: per_doc(chars * (base if n == limits.repeat_window else _inside_repeats(word_hash, doc, n))) / all_chars for n in limits.ngrams}
    failed = (n_words < limits.min_words) | (100 * n_repeat > limits.repeat_percent * n_words)
    kept = ~failed & (n_symbols <= limits.symbols_per_word * n_words) & (dup_line_chars / all_chars <= limits.line_chars)
    for n, most in limits.ngrams.items():
        kept &= coverage[n] <= most
    return {
        "n_words": n_words, "word_chars": word_chars, "n_symbols": n_symbols, "n_dup_lines": dup_lines, "n_repeat_words": n_repeat,
        "base_failed": failed, "kept": kept, "dup_line_chars": dup_line_chars / all_chars, "coverage": np.stack([coverage[n] for n in limits.ngrams], 1),
    }


def _judge(limits: RepetitionLimits):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, data, offsets in text_chunks(batch.column(1), JUDGED_BYTES):
                found = measure(data, offsets, limits)
                share = found.pop("coverage")
                cols = {"doc_id": batch.column(0).slice(a, b - a)} | {k: pa.array(v) for k, v in found.items()}
                cols["coverage"] = pa.ListArray.from_arrays(pa.array(np.arange(0, share.size + 1, share.shape[1], dtype="i4")), pa.array(share.ravel()))
                yield pa.RecordBatch.from_pydict(cols)

    return giving_back(run)


def repetition_report(docs: DataFrame, limits: RepetitionLimits | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: its counts, the base verdict and the method's verdict."""
    return docs.select(F.col(id_col).cast("long"), F.col(text_col)).mapInArrow(_judge(limits or RepetitionLimits()), SCHEMA)


def keep_good(docs: DataFrame, limits: RepetitionLimits | None = None, text_col: str = "text") -> DataFrame:
    """The rows that pass, with their columns as they were; the verdict is made where the row is, without a shuffle."""
    limits = limits or RepetitionLimits()
    names, schema = docs.columns, docs.schema
    at = names.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, data, offsets in text_chunks(batch.column(at), JUDGED_BYTES):
                kept = measure(data, offsets, limits)["kept"]
                if kept.any():
                    yield batch.slice(a, b - a).filter(pa.array(kept))

    return docs.mapInArrow(giving_back(run), schema)
