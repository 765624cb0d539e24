import base64
import hashlib

import numpy as np
from depkeeper import _tokenizer_assets
import pytest
import tiktoken
from conftest import prose
from depkeeper.llm import byte_bpe
from depkeeper.llm.registry import multi_vocabulary


@pytest.fixture(scope="module")
def library():
    with open(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def want(library, text):
    ids = library.encode_ordinary(text or "")
    return len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256((text or "").encode()).hexdigest()


def test_odd_texts(library, make_docs, odd_docs):
    more = ["<|endoftext|>", "a" * 5000, " " * 3000 + "x", "ab" * 700, "aaaa" * 400 + "b" * 900, "日本語のテキスト🙂🙂 it's we'll", "​  \r\n\r\n", "".join(map(chr, range(1, 2000)))]
    docs = odd_docs.unionByName(make_docs([(50 + i, t) for i, t in enumerate(more)]))
    got = sorted(str((r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256)) for r in byte_bpe.round_trip(docs, multi_vocabulary()).collect())
    assert got == sorted(str((r.doc_id, *want(library, r.text))) for r in docs.collect())


def test_documents(spark, library):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    got = sorted(map(tuple, byte_bpe.round_trip(docs, multi_vocabulary()).collect()))
    assert got == sorted((r.doc_id, *want(library, r.text)) for r in docs.collect())


def test_encode_decode_and_count(library, odd_docs):
    v = multi_vocabulary()
    ids = byte_bpe.encode(odd_docs, v)
    texts = sorted((str(r.doc_id), r.text or "") for r in odd_docs.collect())
    assert sorted((str(r.doc_id), bytes(r.data).decode()) for r in byte_bpe.decode(ids, v).collect()) == texts
    assert sorted((str(r.doc_id), r.n_tokens) for r in byte_bpe.token_counts(odd_docs, v).collect()) == sorted((i, len(library.encode_ordinary(t))) for i, t in texts)


def test_a_task_may_forget_its_words(monkeypatch, library):
    monkeypatch.setattr(byte_bpe, "REMEMBERED", 3)
    encoder = byte_bpe.Encoder(multi_vocabulary())
    for k in range(4):
        texts = [prose(k, 20), "", prose(k + 1, 30)]
        ids, start = encoder.encode(texts)
        assert [ids[a:b].tolist() for a, b in zip(start, start[1:])] == [library.encode_ordinary(t) for t in texts]


def test_long_words_are_merged_alike(library):
    v = multi_vocabulary()
    for word in ("ab" * 600, "zq" * 50 + "the" * 300, "é" * 700, "=" * 2000):
        assert v._merge_long(word.encode()).tolist() == library._core_bpe.encode_single_piece(word.encode())
        out = [None]
        v._merge_equal(np.frombuffer(word.encode(), "u1").reshape(1, -1), np.array([0]), out)
        assert out[0].tolist() == v._merge_long(word.encode()).tolist()


def test_empty(make_docs):
    assert byte_bpe.round_trip(make_docs([]), multi_vocabulary()).count() == 0


def test_kept_columns_may_have_clashing_names(spark):
    docs = spark.createDataFrame([(1, "a b", 7, 8, "x"), (2, None, None, 9, "y")], "doc_id long, text string, n_tokens int, ids int, lang string")
    rows = byte_bpe.encode(docs, multi_vocabulary(), keep=("doc_id", "n_tokens", "ids", "lang")).collect()
    assert rows[0].asDict().keys() == {"doc_id", "doc_id_", "n_tokens_", "ids_", "lang", "n_tokens", "ids"}
    assert [(r.doc_id, r.doc_id_, r.n_tokens_, r.ids_, r.lang, r.n_tokens, len(r.ids)) for r in rows] == [(1, 1, 7, 8, "x", 2, 2), (2, 2, None, 9, "y", 0, 0)]
