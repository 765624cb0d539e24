import random
from collections import Counter

import pytest

pipeline = pytest.importorskip("corpus_pipeline")

from conftest import prose  # noqa: E402
from test_byte_bpe import library  # noqa: E402, F401
from test_exact_dedup import digest  # noqa: E402
from test_quality_rules import brute as quality  # noqa: E402
from depkeeper.llm.quality_rules import RepetitionLimits  # noqa: E402
from depkeeper.llm.mixing import mix_report  # noqa: E402
from depkeeper.llm.simhash import similar_groups  # noqa: E402


def test_every_stage(spark, make_docs, odd_docs, library, tmp_path):  # noqa: F811
    r = random.Random(4)
    rows = [(100 + i, prose(i, 120 + i % 60), f"s{i % 4}") for i in range(60)]
    for i in range(20):  # near copies
        words = rows[i][1].split()
        words[r.randrange(len(words))] = "changed"
        rows.append((300 + i, " ".join(words), "s1"))
    rows += [(400 + i, rows[i][1].replace(" ", "  "), "s2") for i in range(10)] + [(500, "no " * 50), (501, "| # " * 40 + prose(9, 30))]
    docs = odd_docs.unionByName(make_docs(rows))
    assert [n for n, _ in pipeline.STAGES] == ["quality rules", "exact dedup", "simhash near-dedup", "mixing", "byte-level bpe"]
    for k, (_, stage) in enumerate(pipeline.STAGES):
        path = str(tmp_path / str(k))
        before = docs.collect()
        out = stage(spark, docs, "")
        if k < 4:
            assert out.schema == docs.schema
        if k == 0:
            want = Counter(str(x) for x in before if quality(x.text, RepetitionLimits())[6])
        elif k == 1:
            first = {}
            for x in before:
                key = digest(x.text)
                if key not in first or (x.doc_id is not None and (first[key].doc_id is None or x.doc_id < first[key].doc_id)):
                    first[key] = x
            want = Counter(map(str, first.values()))
        elif k == 2:
            group = {x.doc_id: x.component_id for x in similar_groups(docs).collect()}
            assert sum(group[300 + i] == 100 + i for i in range(20)) >= 19
            want = Counter(str(x) for x in before if x.doc_id is None or group[x.doc_id] == x.doc_id)
        elif k == 3:
            taken = {x.doc_id: x.taken // max(x.size, 1) for x in mix_report(docs).collect()}
            want = Counter({str(x): taken[x.doc_id] for x in before if taken[x.doc_id]})
        else:
            want = Counter(str((x.doc_id, x.lang, x.source, library.encode_ordinary(x.text or ""))) for x in before)
            assert Counter(str((x.doc_id, x.lang, x.source, list(x.ids))) for x in out.collect()) == want
            assert all(x.n_tokens == len(x.ids) for x in out.collect())
            continue
        out.write.parquet(path)
        docs = spark.read.parquet(path)
        assert Counter(map(str, docs.collect())) == want


def test_run(spark):
    out = pipeline.run(spark, "/root/testdata/sf0.001")
    assert out.columns == ["doc_id", "lang", "source", "n_tokens", "ids"] and out.count() > 100
