"""Suffix-array dedup: removes every byte inside a string of 200 bytes that starts elsewhere too.

Suffixes are sorted with a difference cover (mod 3): triples at the sampled
positions are sorted and named, the names' string is sorted by recursion, the
remaining suffixes are merged in, and adjacent suffixes are compared over 200
bytes. As only 200 bytes matter, recursion ends when names stand for that many.

A suffix for every byte of a corpus is too much to sort (the README has figures),
so what cannot differ is left out first, without loss:

1. Anchors. Every window of 200 bytes has an anchor, the least hash among its
   32-byte strings (leftmost of equal ones). Equal windows have equal anchors.
   Consecutive windows with the same anchor are a family, and its context is the
   text they cover. Families whose anchor string occurs once hold no repeat.
2. Contexts. Families of an anchor with the same context hold the same windows:
   two or more of them repeat as a whole, and one stands for all.
3. Only contexts that share an anchor with other contexts are gathered, all of
   one anchor together, as equal windows share it.
4. Stretches. Equal windows start equally far before their anchor. The windows of
   a context are taken in four ranges of that distance, each with the 158 or 159
   bytes around the anchor that all its windows hold; only ranges whose bytes
   another context has too are suffix-sorted.

An anchor with more than ``CROWD`` different contexts is not gathered in one
task: its windows' hashes (128 bits with the anchor's) are counted one by one.

Texts meet their repeats in joins on the document; a document's own lists are as
long as its text at most. Defined results: a null text counts as empty; rows that
repeat an id are separate documents, and repeat each other; texts under 200 bytes
are never touched; an empty table gives an empty result; columns other than id
and text are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import RollingHash, drop_table, materialise, mix64, spare_names, text_chunks

WIDTH = 200
GRAM = 32
#: Different contexts of an anchor that one task sorts at most.
CROWD = 4_000
#: Bytes of contexts that are sorted at once, unless one anchor has more.
SORT_BYTES = 1 << 20
#: Bytes of text whose families are found at once, unless one text has more: the work arrays stay in a core's cache.
FAMILY_BYTES = 1 << 18
#: Stretches around an anchor that are compared before contexts are sorted.
STRETCHES = 4
_PLACE = 24  # bits of an anchor key that hold its place
_GRAM_SEED = 11


def difference_cover_sort(s: np.ndarray, width: int | None = None) -> np.ndarray:
    """The suffix array of ``s``: integers from 0 to 2**21 - 2, and at most 3,000,000 of them, so that three names fit into 63 bits.

    With a width, suffixes that agree in so many symbols come in any order, next to each other.
    """
    n = len(s)
    if n > 3_000_000:
        raise ValueError("a longer string has to be sorted in parts")
    if n < 3:
        return np.array(sorted(range(n), key=lambda i: s[i:].tolist()), "i8")
    t = np.concatenate([s.astype("i8") + 1, np.zeros(3, "i8")])  # 0 ends the string
    ones, twos = np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3)
    sample = np.concatenate([ones, twos])
    triple = (t[sample] << 42) | (t[sample + 1] << 21) | t[sample + 2]
    order = np.argsort(triple)
    fresh = np.concatenate([[0], (np.diff(triple[order]) != 0).astype("i8")])
    name = np.empty(len(sample), "i8")
    name[order] = np.cumsum(fresh)
    if fresh.sum() + 1 < len(sample) and (width is None or width > 3):
        order = difference_cover_sort(name, width and -(-width // 3))
    rank = np.zeros(n + 3, "i8")
    rank[sample[order]] = np.arange(1, len(sample) + 1)
    by_rank = sample[order]
    by_rank = by_rank[by_rank < n]
    zeros = np.arange(0, n, 3)
    zeros = zeros[np.argsort((t[zeros] << 32) | rank[zeros + 1], kind="stable")]
    one, two = by_rank[by_rank % 3 == 1], by_rank[by_rank % 3 == 2]
    pair = lambda i: (t[i] << 32) | rank[i + 1]
    three = lambda i: (t[i] << 42) | (t[i + 1] << 21) | rank[i + 2]
    before = np.searchsorted(pair(one), pair(zeros)) + np.searchsorted(three(two), three(zeros))
    out = np.empty(n, "i8")
    at = np.arange(len(zeros)) + np.maximum.accumulate(before)  # falls only where a width leaves the order open
    out[at] = zeros
    rest = np.ones(n, bool)
    rest[at] = False
    out[rest] = by_rank
    return out


def _families(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, ...]:
    """Of all texts of a chunk: (text, first window's start in it, windows, anchor hash, context hash)."""
    hashes = RollingHash(data, seed=_GRAM_SEED)
    h = hashes.windows(GRAM)
    span = WIDTH - GRAM + 1
    windows = len(h) - span + 1
    if windows <= 0:
        return tuple(np.zeros(0, k) for k in ("i8", "i8", "i8", "u8", "u8"))
    place = np.arange(len(h), dtype="u8")
    key = ((h >> np.uint64(_PLACE)) << np.uint64(_PLACE)) | place
    padded = np.concatenate([key, np.full(-len(key) % span, np.iinfo("u8").max, "u8")]).reshape(-1, span)
    left = np.minimum.accumulate(padded, 1).ravel()
    right = np.minimum.accumulate(padded[:, ::-1], 1)[:, ::-1].ravel()
    anchor = np.minimum(right[:windows], left[span - 1 : span - 1 + windows]) & np.uint64((1 << _PLACE) - 1)
    text = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))[:windows]
    whole = np.arange(windows) + WIDTH <= offsets[text + 1]
    first = whole.copy()
    first[1:] &= (anchor[1:] != anchor[:-1]) | ~whole[:-1] | (text[1:] != text[:-1])
    start = np.flatnonzero(first)
    ends = np.flatnonzero(whole & ~np.append(whole[1:] & ~first[1:], False)) + 1
    return text[start], start - offsets[text[start]], ends - start, h[anchor[start].astype("i8")], hashes.ranges(start, ends - 1 + WIDTH)


def _pieces(data: np.ndarray, offsets: np.ndarray) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(text, start of the piece in it, bytes, offsets): a chunk, or a text too long for anchor places in overlapping pieces."""
    most = 1 << (_PLACE - 1)
    if len(data) <= most:
        yield 0, 0, data, offsets
        return
    for at in range(0, len(data), most):
        piece = data[at : at + most + WIDTH - 1]
        yield 0, at, piece, np.array([0, len(piece)])


def _family_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a, b, data, offsets in text_chunks(batch.column(2), FAMILY_BYTES):
            ids, keys = (batch.column(i).slice(a, b - a) for i in (0, 1))
            for _, at, piece, cuts in _pieces(data, offsets):
                text, start, n, gram, context = _families(piece, cuts)
                take = pa.array(text)
                yield pa.RecordBatch.from_arrays(
                    [ids.take(take), keys.take(take), pa.array(start + at), pa.array(n), pa.array(gram.view("i8")), pa.array(context.view("i8"))], ["doc_id", "text_key", "start", "windows", "gram", "context"]
                )


_FAMILY = "doc_id long, text_key long, start long, windows long, gram long, context long"


def _documents(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("text_key"), text.alias("text"))


def _cut_contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(text, wanted) -> (gram, context, bytes) of each wanted family."""
    for batch in batches:
        for row in range(batch.num_rows):
            raw = batch.column(0)[row].as_py().encode()
            wanted = batch.column(1)[row].values
            gram, context, start, n = (wanted.field(k) for k in ("gram", "context", "start", "windows"))
            pieces = [raw[s : s + w - 1 + WIDTH] for s, w in zip(start.to_pylist(), n.to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([gram, context, pa.array(pieces, pa.binary())], ["gram", "context", "piece"])


def repeated_starts(pieces: list[bytes]) -> np.ndarray:
    """Marks the bytes of all pieces, one after the other, at which a window starts that starts elsewhere too."""
    data = np.frombuffer(b"\x00".join([*pieces, b""]), "u1")
    size = np.array([len(p) for p in pieces], "i8")
    last = np.cumsum(size + 1) - 1  # places of the separators
    s = data.astype("i8") + 1
    s[last] = 0
    room = np.repeat(last, size + 1) - np.arange(len(data))
    order = difference_cover_sort(s, WIDTH)
    order = order[room[order] >= WIDTH]
    h = RollingHash(data, seed=13).windows(WIDTH)
    same = h[order[1:]] == h[order[:-1]]
    twice = np.zeros(len(data), bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    keep = np.ones(len(data), bool)
    keep[last] = False
    return twice[keep]


def contenders(grams: np.ndarray, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(piece, first, last): the windows of each context that others of its anchor may repeat; no other window is repeated.

    A window's lead is how far before the anchor it starts, and equal windows have
    the same lead. The leads from 0 to 168 are dealt to ``STRETCHES`` ranges; all
    windows of a range hold the stretch that its first and last one share, so those
    of a context whose stretch no other context has are out.
    """
    size = np.array([len(p) for p in pieces])
    begin = np.cumsum(size) - size
    hashes = RollingHash(np.frombuffer(b"".join(pieces), "u1"), seed=_GRAM_SEED)
    h = hashes.windows(GRAM)
    places = np.flatnonzero(h == np.repeat(grams.view("u8"), size)[: len(h)])
    anchor = places[np.searchsorted(places, begin)]  # the leftmost of equal ones, here too
    most = anchor - begin  # the first window's lead
    least = most - (size - WIDTH)
    bounds = np.linspace(0, WIDTH - GRAM + 1, STRETCHES + 1).astype("i8")
    may = np.zeros((len(pieces), STRETCHES), bool)
    for k, (a, b) in enumerate(zip(bounds[:-1], bounds[1:], strict=True)):
        has = np.flatnonzero((least < b) & (most >= a))
        key = mix64(hashes.ranges(anchor[has] - a, anchor[has] - (b - 1) + WIDTH) ^ grams.view("u8")[has])
        _, which, n = np.unique(key, return_inverse=True, return_counts=True)
        may[has[n[which] > 1], k] = True
    edge = np.diff(may.astype("i1"), axis=1, prepend=0, append=0)
    piece, low = np.nonzero(edge == 1)
    high = np.nonzero(edge == -1)[1]
    first = most[piece] - np.minimum(bounds[high] - 1, most[piece])
    last = most[piece] - np.maximum(bounds[low], least[piece]) + 1
    return piece, first, last


def _runs(mark: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    edge = np.diff(np.concatenate([[0], mark.astype("i1"), [0]]))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def _sort_contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (gram, context, piece) in the order of gram -> (gram, context, first, last): ranges of repeated window starts."""

    def judged(rows: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
        left = [c.tolist() for c in contenders(np.array([g for g, _, _ in rows], "i8"), [p for _, _, p in rows])]
        cut = [rows[i][2][a : b - 1 + WIDTH] for i, a, b in zip(*left, strict=True)]
        twice = repeated_starts(cut)
        out: list[tuple[int, int, int, int]] = []
        at = 0
        for i, a, piece in zip(*left[:2], cut, strict=True):
            for x, y in zip(*_runs(twice[at : at + len(piece)]), strict=True):
                out.append((*rows[i][:2], a + int(x), a + int(y)))
            at += len(piece)
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (zip(*out, strict=True) if out else ([],) * 4)], ["gram", "context", "first", "last"])

    rows: list[tuple[int, int, bytes]] = []
    held = 0
    for batch in batches:
        for row in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
            if held >= SORT_BYTES and row[0] != rows[-1][0]:
                yield judged(rows)
                rows, held = [], 0
            rows.append(row)
            held += len(row[2])
    if rows:
        yield judged(rows)


def _window_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (gram, context, piece) -> (gram, context, first, window): the hash of every window."""
    for batch in batches:
        for gram, context, piece in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
            h = RollingHash(np.frombuffer(piece, "u1"), seed=17).windows(WIDTH)
            n = len(h)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(n, gram)), pa.array(np.full(n, context)), pa.array(np.arange(n)), pa.array(h.view("i8"))], ["gram", "context", "first", "window"])


def repeated_ranges(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", crowd: int = CROWD) -> DataFrame:
    """(doc_id, text_key, first, last): ranges of bytes at which repeated windows start, for the documents that have any."""
    texts = _documents(docs, id_col, text_col)
    families = materialise(texts.mapInArrow(_family_rows, _FAMILY), "suffix-all-families")  # read twice
    # Written first, so that the join below has nothing but exchanges under it, whose large partitions are split.
    often = materialise(families.groupBy("gram").agg(F.count("*").alias("n")).where("n > 1").select("gram"), "suffix-grams")
    met = materialise(families.join(often, "gram"), "suffix-families")
    drop_table(families)
    contexts = materialise(
        met.groupBy("gram", "context").agg(F.count("*").alias("copies"), F.min(F.struct("doc_id", "text_key", "start", "windows")).alias("one")), "suffix-contexts"
    )
    crowds = contexts.groupBy("gram").agg(F.count("*").alias("contexts")).where("contexts > 1")
    contested = contexts.join(crowds, "gram")
    wanted = contested.groupBy("one.doc_id", "one.text_key").agg(F.collect_list(F.struct("gram", "context", "one.start", "one.windows")).alias("wanted"))
    wanted = wanted.select(F.col("doc_id").alias("of"), F.col("text_key").alias("of_key"), "wanted")
    once = texts.join(wanted, F.col("doc_id").eqNullSafe(F.col("of")) & (F.col("text_key") == F.col("of_key")))
    pieces = once.select("text", "wanted").mapInArrow(_cut_contexts, "gram long, context long, piece binary").dropDuplicates(["gram", "context"])
    pieces = materialise(pieces.join(crowds, "gram"), "suffix-pieces")
    small = pieces.where(F.col("contexts") <= crowd).select("gram", "context", "piece")
    sorted_ = small.repartition("gram").sortWithinPartitions("gram").mapInArrow(_sort_contexts, "gram long, context long, first long, last long")
    windows = pieces.where(F.col("contexts") > crowd).select("gram", "context", "piece").mapInArrow(_window_rows, "gram long, context long, first long, window long")
    windows = materialise(windows, "suffix-windows")
    shared = windows.groupBy("gram", "window").agg(F.count("*").alias("n")).where("n > 1").drop("n")
    counted = windows.join(shared, ["gram", "window"], "left_semi").select("gram", "context", "first", (F.col("first") + 1).alias("last"))
    found = sorted_.unionByName(counted).select("gram", "context", "first", "last")
    verdict = contexts.where("copies > 1").select("gram", "context", F.lit(0).cast("long").alias("first"), F.col("one.windows").alias("last"))
    single = contexts.where("copies = 1").select("gram", "context")
    verdict = materialise(verdict.unionByName(found.join(single, ["gram", "context"], "left_semi")), "suffix-verdicts")
    return met.join(verdict, ["gram", "context"]).select("doc_id", "text_key", (F.col("start") + F.col("first")).alias("first"), (F.col("start") + F.col("last")).alias("last"))


def _covered(size: int, ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The bytes that windows starting in these ranges cover, merged."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(ranges):
        a, b = a, min(b - 1 + WIDTH, size)
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out


def _kept(raw: bytes, gone: list[tuple[int, int]]) -> bytes:
    keep, at = [], 0
    for a, b in gone:
        keep.append(raw[at:a])
        at = b
    return b"".join([*keep, raw[at:]])


def _with_ranges(docs: DataFrame, id_col: str, text_col: str, crowd: int) -> DataFrame:
    ranges = repeated_ranges(docs, id_col, text_col, crowd).distinct().groupBy("doc_id", "text_key").agg(F.collect_list(F.struct("first", "last")).alias("ranges"))
    return materialise(ranges.select(F.col("doc_id").alias("of"), F.col("text_key").alias("of_key"), "ranges"), "suffix-ranges")


def dedup_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", crowd: int = CROWD) -> DataFrame:
    """One row per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    ranges = _with_ranges(docs, id_col, text_col, crowd)
    texts = _documents(docs, id_col, text_col)
    joined = texts.join(ranges, F.col("doc_id").eqNullSafe(F.col("of")) & (F.col("text_key") == F.col("of_key")), "left").select("doc_id", "text", "ranges")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for text, ranges in zip(batch.column(1), batch.column(2), strict=True):
                raw = text.as_py().encode()
                gone = _covered(len(raw), [(r["first"], r["last"]) for r in ranges.as_py() or []])
                rows.append((len(raw), sum(b - a for a, b in gone), len(gone), hashlib.sha256(_kept(raw, gone)).hexdigest()))
            cols = list(zip(*rows, strict=True)) or [()] * 4
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in cols[:3]), pa.array(cols[3], pa.string())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return joined.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def drop_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", crowd: int = CROWD) -> DataFrame:
    """The rows of ``docs`` with repeated strings taken out of their text; bytes of cut characters become U+FFFD."""
    own, key, other, ranges = spare_names(docs, "suffix_id", "suffix_key", "suffix_other", "suffix_ranges")
    found = _with_ranges(docs, id_col, text_col, crowd).toDF(own, other, ranges)
    marked = docs.withColumn(key, F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))))
    joined = marked.join(found, F.col(id_col).cast("long").eqNullSafe(F.col(own)) & (F.col(key) == F.col(other)), "left").select(*docs.columns, ranges)
    at, schema = docs.columns.index(text_col), docs.schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for text, r in zip(batch.column(at).to_pylist(), batch.column(batch.num_columns - 1).to_pylist(), strict=True):
                raw = text.encode() if r else None
                out.append(_kept(raw, _covered(len(raw), [(x["first"], x["last"]) for x in r])).decode(errors="replace") if r else text)
            cols = batch.columns[:-1]
            cols[at] = pa.array(out, pa.string())
            yield pa.RecordBatch.from_arrays(cols, schema.names)

    return joined.mapInArrow(run, schema)
