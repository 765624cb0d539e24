import math
from collections import Counter, defaultdict

import numpy as np
import pytest
from conftest import prose
from depkeeper.llm import kneser_ney as kn


def brute(texts):
    """p(byte after four others) by the definition."""
    texts = [(t or "").encode() for t in texts]
    counts = [Counter(s[i : i + 5] for s in texts for i in range(len(s) - 4))]
    for k in (4, 3, 2, 1):
        counts.append(Counter(g[-k:] for g in counts[-1]))
    levels = []
    for c in counts:
        n = [sum(v == i for v in c.values()) for i in range(5)]
        y = n[1] / (n[1] + 2 * n[2]) if n[1] + n[2] else 0.5
        cut = [min(max(i - (i + 1) * y * n[i + 1] / n[i], 0.1), float(i)) if n[i] else 0.5 for i in (1, 2, 3)]
        total, left = defaultdict(int), defaultdict(float)
        for g, v in c.items():
            total[g[:-1]] += v
            left[g[:-1]] += cut[min(v, 3) - 1]
        levels.append((c, cut, total, left))

    def p(g):
        if not g:
            return 1 / 256
        c, cut, total, left = levels[5 - len(g)]
        rest = p(g[1:])
        if not total[g[:-1]]:
            return rest
        return (max(c[g] - cut[min(c[g], 3) - 1], 0) / total[g[:-1]] if c[g] else 0) + left[g[:-1]] / total[g[:-1]] * rest

    return p


@pytest.mark.parametrize("known", [kn.KNOWN, 40, 3])
def test_model_against_the_definition(make_docs, known):
    """Whatever is decided in the tasks and whatever by joins."""
    texts = [prose(i, 40) for i in range(6)] + ["été 12, ünï 日本語の文章です", None, "", "ab"]
    model = kn.train(make_docs(list(enumerate(texts))))
    p = brute(texts)
    for context in (b"thei", b"zzzz", b" the"):
        assert sum(p(context + bytes([x])) for x in range(256)) == pytest.approx(1)
    docs = make_docs([(1, texts[0]), (2, "zzz | ## qq"), (3, "été"), (4, "abc"), (5, None), (6, "日本語"), (7, texts[1] + "!" + texts[2]), (1, texts[0])])
    by_id = {x.doc_id: (x.text or "").encode() for x in docs.collect()}
    rows = kn.score(docs, model, known=known).collect()
    assert len(rows) == 8
    for r in rows:
        s = by_id[r.doc_id]
        each = [-math.log2(p(s[i : i + 5])) for i in range(len(s) - 4)]
        assert r.n_grams == len(each) and (r.bits is None if not each else r.bits == pytest.approx(sum(each) / len(each), rel=1e-4))


def test_verdicts_against_the_definition(spark, make_docs):
    """Thresholds are quantiles of trusted documents that were not trained on, by language, and verdicts follow."""
    rows = [(i, prose(i, 60 + i % 40), "a", ["en", "xx"][i % 2]) for i in range(60)] + [(100 + i, "#|%" * (20 + i), "a", "en") for i in range(5)]
    docs, labels = make_docs(rows), spark.createDataFrame([(i, 1) for i in range(60)], "doc_id long, quality int")
    held = {r.i for r in spark.range(60).selectExpr("id AS i", f"pmod(xxhash64(id), {kn.FOLDS}) = 0 AS held").where("held").collect()}
    assert 3 < len(held) < 30
    p = brute([t for i, t, *_ in rows if i < 60 and i not in held])
    bits = {i: sum(-math.log2(p(t.encode()[k : k + 5])) for k in range(len(t.encode()) - 4)) / (len(t.encode()) - 4) for i, t, *_ in rows}
    up = lambda x: math.ceil(1000 * x) / 1000
    of = {lang: sorted(up(bits[i]) for i, _, _, own in rows if i in held and own == lang) for lang in ("en", "xx")}
    middle = {lang: own[math.ceil(0.5 * len(own)) - 1] for lang, own in of.items()}
    over = sorted(up(bits[i] - middle[lang]) for i, _, _, lang in rows if i in held)
    limit = {lang: middle[lang] + over[math.ceil(0.7 * len(over)) - 1] for lang in of}
    for r in kn.classify(docs, labels, share=0.7).collect():
        lang = rows[[x[0] for x in rows].index(r.doc_id)][3]
        assert math.log2(r.perplexity) == pytest.approx(bits[r.doc_id], rel=1e-4) and math.log2(r.threshold) == pytest.approx(limit[lang], abs=2e-3)
        assert abs(bits[r.doc_id] - limit[lang]) < 2e-3 or r.kept == (bits[r.doc_id] <= limit[lang])


def test_odd_documents(spark, make_docs, odd_docs):
    docs = odd_docs.unionByName(make_docs([(100 + i, prose(i, 80), "a", [None, "en"][i % 2]) for i in range(30)] + [(200, "#| %&$ 99 ~~ {}^" * 30), (201, prose(3, 50), "a", "xx")]))
    labels = spark.createDataFrame([(100 + i, 1) for i in range(30)] + [(100, 1), (200, 0), (None, 1)], "doc_id long, quality int")
    got = {str(r.doc_id): r for r in kn.classify(docs, labels).collect()}
    assert kn.classify(docs, labels).count() == docs.count()
    assert not got["200"].kept and got["201"].kept and got["4"].kept and got["4"].perplexity is None
    assert sum(got[str(100 + i)].kept for i in range(30)) >= 24


def test_held_out_labels(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    train, held = labels.where("doc_id % 2 = 0"), labels.where("doc_id % 2 = 1")
    rows = kn.classify(docs, train).join(held, "doc_id").collect()
    good, bad = [r.kept for r in rows if r.quality == 1], [r.kept for r in rows if r.quality == 0]
    assert np.mean(good) > 0.95 and np.mean(bad) < 0.10


def test_empty(spark, make_docs):
    labels = spark.createDataFrame([(1, 1)], "doc_id long, quality int")
    assert kn.classify(make_docs([]), labels).count() == 0
    assert kn.classify(make_docs([(1, prose(1, 30))]), labels.where("false")).count() == 1
