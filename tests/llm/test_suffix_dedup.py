import hashlib
import random
import uuid
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from conftest import prose
from depkeeper.llm import suffix_dedup as sd
from depkeeper.llm.common import RollingHash


def brute(rows):
    """rows: (id, text)"""
    raws = [(d, (t or "").encode()) for d, t in rows]
    seen = Counter(r[i : i + 200] for _, r in raws for i in range(len(r) - 199))
    out = []
    for d, r in raws:
        gone = [False] * len(r)
        for i in range(len(r) - 199):
            if seen[r[i : i + 200]] > 1:
                gone[i : i + 200] = [True] * 200
        spans = sum(g and (i == 0 or not gone[i - 1]) for i, g in enumerate(gone))
        out.append(str((d, len(r), sum(gone), spans, hashlib.sha256(bytes(b for b, g in zip(r, gone) if not g)).hexdigest())))
    return sorted(out)


@pytest.mark.parametrize("text", ["", "a", "ba", "aaaaaaaaaa", "abcabcabcabc", "mississippi", "the cat the cat the dog " * 9])
def test_suffix_array(text):
    s = np.frombuffer(text.encode(), "u1")
    assert sd.difference_cover_sort(s).tolist() == sorted(range(len(text)), key=lambda i: text[i:])


def test_suffix_array_of_random_strings():
    r = random.Random(5)
    for n in [*range(1, 60), 500, 1001, 1002]:
        text = "".join(r.choice("ab" if n % 2 else "abcdefg") for _ in range(n))
        assert sd.difference_cover_sort(np.frombuffer(text.encode(), "u1")).tolist() == sorted(range(n), key=lambda i: text[i:]), text


def planted(make_docs):
    shared, long = prose(50, 60), prose(51, 400)
    rows = [(i, prose(100 + i, 50) + " " + shared + " " + prose(200 + i, 40)) for i in range(12)]
    rows += [(20, long), (21, long), (22, long[:700] + "X" + long[701:]), (23, long[300:500]), (24, long[300:499]), (25, "é" * 150 + "ab"), (26, "z" + "é" * 150)]
    rows += [(30, "ab" * 300), (31, "x" * 1000), (32, "y" * 200), (33, "y" * 199), (34, "q" * 201), (35, prose(60, 30) + shared[:230] + prose(61, 30) + shared[:230])]
    rows += [(40, "\x00" * 100 + "b" * 99), (41, "\x00" * 100 + "b" * 100), (42, "c\x00" + "\x00" * 100 + "b" * 100)]
    return make_docs(rows)


@pytest.mark.parametrize("crowd", [4_000, 2])
def test_against_brute_force(make_docs, odd_docs, crowd):
    docs = odd_docs.where("length(text) < 100000 or text is null").unionByName(planted(make_docs))
    got = sorted(str(tuple(r)) for r in sd.dedup_report(docs, crowd=crowd).collect())
    assert got == brute([(r.doc_id, r.text) for r in docs.collect()])


def test_against_brute_force_on_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    got = sorted(str(tuple(r)) for r in sd.dedup_report(docs).collect())
    assert got == brute([(r.doc_id, r.text) for r in docs.collect()])


def test_pieces_of_a_long_text(monkeypatch, make_docs):
    monkeypatch.setattr(sd, "_PLACE", 11)
    text = prose(70, 200)
    data = np.frombuffer((text + prose(71, 300) + text).encode(), "u1")
    starts = [(at + s, at + s + n) for _, at, piece, cuts in sd._pieces(data, np.array([0, len(data)])) for _, s, n, _, _ in zip(*sd._families(piece, cuts))]
    assert starts[0][0] == 0 and starts[-1][1] == len(data) - 199 and all(a[1] == b[0] for a, b in zip(starts, starts[1:]))


def test_rows_keep_their_columns(make_docs):
    docs = planted(make_docs)
    out = sd.drop_repeats(docs)
    assert out.schema == docs.schema
    want = {r.doc_id: r.n_bytes - r.n_removed for r in sd.dedup_report(docs).collect()}
    assert {r.doc_id: len(r.text.encode()) for r in out.where("doc_id not in (25, 26)").collect()} == {d: n for d, n in want.items() if d not in (25, 26)}


def test_empty(make_docs):
    assert sd.dedup_report(make_docs([])).count() == 0 and sd.drop_repeats(make_docs([])).count() == 0


@pytest.mark.parametrize("width", [1, 3, 4, 10, 200])
def test_suffixes_sorted_by_their_first_symbols(width):
    r = random.Random(width)
    for n in [*range(1, 40), 700, 1500]:
        text = "".join(r.choice("ab") for _ in range(n))
        text = (text[: n // 3] * 3 + text)[:n] if n % 2 else text
        order = sd.difference_cover_sort(np.frombuffer(text.encode(), "u1"), width).tolist()
        assert sorted(order) == list(range(n))
        heads = [text[i : i + width] for i in order]
        assert heads == sorted(heads), (text, width)


def contexts_of_one_anchor():
    """Pieces of one anchor: 40 that share nothing else, and pairs that share the windows of some leads."""
    r = random.Random(9)
    noise = lambda n: bytes(r.randrange(97, 123) for _ in range(n))
    anchor = noise(32)
    pieces = [noise(168) + anchor + noise(168) for _ in range(40)]
    for left in (0, 1, 41, 42, 43, 84, 126, 167, 168):
        shared = noise(left) + anchor + noise(168 - left)
        pieces += [noise(168 - left) + shared + noise(left) for _ in range(2)]
    pieces += [pieces[-1][150:], pieces[-3][:201], pieces[-5][160:361]]
    gram = RollingHash(np.frombuffer(anchor, "u1"), seed=11).windows(32).view("i8")[0]
    return gram, pieces


def test_contexts_that_share_an_anchor_only_are_not_sorted(monkeypatch):
    gram, pieces = contexts_of_one_anchor()
    sort, sizes = sd.repeated_starts, []
    monkeypatch.setattr(sd, "repeated_starts", lambda cut: sizes.append(sum(map(len, cut))) or sort(cut))

    def judged(some):
        rows = pa.RecordBatch.from_arrays([pa.array([gram] * len(some)), pa.array(range(len(some))), pa.array(some, pa.binary())], ["gram", "context", "piece"])
        return {(c, i) for out in sd._sort_contexts(iter([rows])) for _, c, a, b in zip(*(x.to_pylist() for x in out.columns)) for i in range(a, b)}

    assert judged(pieces[:40]) == set() and sum(sizes) == 0
    seen = Counter(p[i : i + 200] for p in pieces for i in range(len(p) - 199))
    want = {(c, i) for c, p in enumerate(pieces) for i in range(len(p) - 199) if seen[p[i : i + 200]] > 1}
    assert len(want) > 18 and judged(pieces) == want
    assert sizes[-1] < sum(map(len, pieces)) / 3


def test_each_text_is_hashed_once(make_docs, monkeypatch, tmp_path):
    find = sd._family_rows

    def noted(batches):
        for batch in batches:
            (tmp_path / uuid.uuid4().hex).write_text(str(batch.num_rows))
            yield from find(iter([batch]))

    monkeypatch.setattr(sd, "_family_rows", noted)
    docs = planted(make_docs)
    sd.dedup_report(docs).collect()
    assert sum(int(f.read_text()) for f in tmp_path.iterdir()) == docs.count()
