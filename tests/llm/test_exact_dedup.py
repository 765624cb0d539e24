import hashlib
import re

from depkeeper.llm.exact_dedup import DigestIndex, drop_exact_copies, exact_dedup


def digest(text):
    return hashlib.sha256(re.sub(r"[\x20\x09-\x0D]+", " ", text or "").encode()).hexdigest()


def test_against_brute_force(odd_docs):
    rows = [(r.doc_id, digest(r.text)) for r in odd_docs.collect()]
    want = []
    for d, h in rows:
        ids = [x for x, g in rows if g == h]
        want.append((d, min((x for x in ids if x is not None), default=None), len(ids), h))
    got = exact_dedup(odd_docs).collect()
    assert sorted(map(str, want)) == sorted(str((r.doc_id, r.keep_id, r.group_size, r.text_sha256)) for r in got)
    assert sum(r.kept for r in got) == len({h for _, h in rows})


def test_whitespace_runs_are_one_space(make_docs):
    docs = make_docs([(1, "a b\tc"), (2, "a\n b  c"), (3, "a bc"), (4, " a b c"), (5, "a b c"), (6, "a b c")])
    assert {r.doc_id: r.keep_id for r in exact_dedup(docs).collect()} == {1: 1, 2: 1, 3: 3, 4: 4, 5: 1, 6: 6}


def test_rows_that_stay_keep_their_columns(odd_docs):
    out = drop_exact_copies(odd_docs)
    assert out.schema == odd_docs.schema
    assert sorted(r.doc_id or 0 for r in out.collect()) == [0, 1, 3, 4, 6, 7, 8, 9]


def test_the_index_remembers_earlier_batches(spark, make_docs):
    index = DigestIndex.open(spark, buckets=3)
    first = {r.id: r.kept for r in index.ingest(make_docs([(1, "one"), (2, "two"), (3, "two")])).collect()}
    second = {r.id: (r.keep_id, r.kept) for r in index.ingest(make_docs([(4, "two"), (5, "three")])).collect()}
    assert first == {1: True, 2: True, 3: False}
    assert second == {4: (2, False), 5: (5, True)}
    again = DigestIndex.open(spark, index.path, 3)
    assert again.rows().count() == 3 and again.compact().rows().count() == 3
    plan = again.rows().join(index.rows().hint("merge"), "digest", "left_anti")._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Exchange" not in plan


def test_empty(make_docs):
    assert exact_dedup(make_docs([])).count() == 0 and drop_exact_copies(make_docs([])).count() == 0
