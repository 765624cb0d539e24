import base64
from collections import Counter

from depkeeper import _tokenizer_assets
import tiktoken
from depkeeper.llm.registry import single_vocabulary
from depkeeper.llm.token_counts import answers, context_table, length_histogram, quantile


def lengths(rows):
    with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    return [len(enc.encode_ordinary(r.text or "")) for r in rows]


def test_against_brute_force(spark, odd_docs):
    for docs in (odd_docs, spark.read.parquet("/root/testdata/sf0.001/documents.parquet")):
        n = lengths(docs.collect())
        table = context_table(length_histogram(docs, single_vocabulary())).cache()
        count = Counter(n)
        want = sorted((x, c, sum(y >= x for y in n), sum(y for y in n if y >= x), sum(min(x, y) for y in n), round(sum(y <= x for y in n) / len(n), 9)) for x, c in count.items())
        assert sorted((*tuple(r)[:5], round(r.share_at_most, 9)) for r in table.collect()) == want
        limits = [1, 17, 512, 10**6]
        got = {r.context: (r.docs_over, r.truncated_tokens, r.total_tokens) for r in answers(table, limits).collect()}
        assert got == {x: (sum(y > x for y in n), sum(min(x, y) for y in n), sum(n)) for x in limits}
        for share in (0.01, 0.5, 0.9, 1.0):
            assert quantile(table, share) == sorted(n)[max(0, -int(-share * len(n) // 1) - 1)]


def test_empty(make_docs):
    table = context_table(length_histogram(make_docs([]), single_vocabulary()))
    assert table.count() == 0 and quantile(table, 0.5) is None and answers(table, [5]).count() == 0
