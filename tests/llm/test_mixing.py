from collections import Counter, defaultdict

import pytest
from conftest import prose
from depkeeper.llm.mixing import mix, mix_report, plan_repeats, water_fill, word_count
from pyspark.sql import functions as F


def fill(sizes, weights, epochs=3):
    """Iterative water-filling."""
    total, capped = sum(sizes.values()), set()
    while True:
        left = total - sum(epochs * sizes[s] for s in capped)
        share = sum(weights[s] for s in sizes if s not in capped)
        level = {s: left * weights[s] / share for s in sizes if s not in capped}
        over = {s for s, t in level.items() if t > epochs * sizes[s]}
        if not over:
            return level | {s: epochs * sizes[s] for s in capped}
        capped |= over


@pytest.mark.parametrize("sizes", [[100, 1, 1], [5, 5, 5, 5], [1000, 10, 200, 3, 1, 0], [0, 0, 7]])
def test_water_fill_is_the_fixed_point(spark, sizes):
    names = [f"s{i}" for i in range(len(sizes))]
    weights = {s: 1 + i % 3 for i, s in enumerate(names)}
    df = spark.createDataFrame([(s, n, weights[s]) for s, n in zip(names, sizes)], "source string, source_size long, weight int")
    want = fill(dict(zip(names, sizes)), weights)
    assert {r.source: r.target for r in water_fill(df).collect()} == pytest.approx(want)


def test_words(spark, odd_docs):
    want = {str((r.doc_id, r.text and r.text[:9])): len((r.text or "").split()) for r in odd_docs.collect()}
    assert {str((r.doc_id, r.text and r.text[:9])): r.n for r in odd_docs.select("doc_id", "text", word_count(F.col("text")).alias("n")).collect()} == want


def test_report_and_mixed_rows_agree(make_docs, odd_docs):
    docs = odd_docs.unionByName(make_docs([(100 + i, prose(i, 20 + i % 30), f"s{i % 7}") for i in range(300)]))
    report = mix_report(docs).collect()
    assert sorted(map(str, report)) == sorted(map(str, mix_report(docs).collect()))
    assert len(report) == docs.count()
    taken, target, largest = defaultdict(int), {}, defaultdict(int)
    for r in report:
        assert 0 <= r.taken <= 3 * r.size
        taken[r.source] += r.taken
        target[r.source] = r.target
        largest[r.source] = max(largest[r.source], r.size)
    assert all(abs(taken[s] - target[s]) <= largest[s] for s in target)
    assert target == pytest.approx(fill({r.source: r.source_size for r in report}, {s: 1 + i % 3 for i, s in enumerate(sorted(target, key=lambda s: (s is None, s or "")))}))
    mixed = mix(docs)
    assert mixed.schema == docs.schema
    words = Counter()
    for r in mixed.collect():
        words[r.source] += len((r.text or "").split())
    assert {s: n for s, n in words.items() if n} == {s: n for s, n in taken.items() if n}


def test_given_weights(spark, make_docs):
    docs = make_docs([(i, prose(i, 50), "ab"[i % 2]) for i in range(40)])
    weights = spark.createDataFrame([("a", 3), ("b", 0)], "source string, weight int")
    assert {r.source: r.repeats for r in plan_repeats(docs.select("doc_id", "source", word_count(F.col("text")).alias("size")), weights).collect()} == {"a": 2, "b": 0}


def test_empty(make_docs):
    assert mix_report(make_docs([])).count() == 0 and mix(make_docs([])).count() == 0
