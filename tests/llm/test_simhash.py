import random
import re

import xxhash
from conftest import prose
from depkeeper.llm import simhash
from depkeeper.llm.components import components
from depkeeper.llm.simhash import close_links, drop_near_copies, near_groups, similar_groups
from pyspark.sql import functions as F

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def fingerprint(text, n=3):
    words = WORD.findall(re.sub("[A-Z]+", lambda m: m[0].lower(), text or ""))
    if not words:
        return 0
    shingles = [" ".join(words)] if len(words) < n else [" ".join(words[i : i + n]) for i in range(len(words) - n + 1)]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def group(nodes, linked):
    root = {x: x for x in nodes}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in linked:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {x: find(x) for x in nodes}


def brute(rows, distance=2):
    prints = [(d, fingerprint(t)) for d, t in rows]
    linked = [(a, b) for i, (a, x) in enumerate(prints) for b, y in prints[:i] if (x ^ y).bit_count() <= distance]
    comp = group({d for d, _ in prints}, linked)
    return sorted((d, f"{x:016x}", comp[d]) for d, x in prints)


def test_against_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    assert sorted(map(tuple, near_groups(docs).collect())) == brute([(r.doc_id, r.text) for r in docs.collect()])


def test_odd_texts(odd_docs):
    docs = odd_docs.where("doc_id is not null")
    got = sorted(map(tuple, near_groups(docs).collect()))
    assert got == brute([(r.doc_id, r.text) for r in docs.collect()])
    assert [r.component_id for r in near_groups(odd_docs).where("doc_id is null").collect()] == [None]


def test_crowded_blocks_lose_no_link(spark):
    r = random.Random(3)
    seeds = [r.getrandbits(64) for _ in range(4)]
    prints = list({s ^ (1 << r.randrange(16)) ^ (1 << r.randrange(64)) for s in seeds for _ in range(90)} | {r.getrandbits(64) for _ in range(50)})
    nodes = spark.createDataFrame([(x - (1 << 64) if x >> 63 else x, i) for i, x in enumerate(prints)], "f0 long, node long")
    for distance in (0, 1, 2):
        want = group(range(len(prints)), [(i, j) for i, x in enumerate(prints) for j, y in enumerate(prints[:i]) if (x ^ y).bit_count() <= distance])
        for hot in (4, 1000):
            got = group(range(len(prints)), [(x.a, x.b) for x in close_links(nodes, distance, hot=hot).collect()])
            assert got == want, (distance, hot)


def test_components_of_a_long_chain(spark):
    n = 200
    order = random.Random(1).sample(range(n), n)
    links = spark.createDataFrame([(a, b) for a, b in zip(order, order[1:])] + [(1000, 1001), (1001, 1000), (7, 7)], "a long, b long")
    got = {r.node: r.component for r in components(links).collect()}
    assert got == dict.fromkeys(range(n), 0) | {1000: 1000, 1001: 1000}


def test_small_tables_are_few_files(spark, make_docs):
    """However many partitions a shuffle has: each file starts processes."""
    held = {"spark.sql.shuffle.partitions": "40", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    before = {k: spark.conf.get(k) for k in held}
    try:
        for k, v in held.items():
            spark.conf.set(k, v)
        found = components(spark.range(300).select(F.col("id").alias("a"), (F.col("id") - F.col("id") % 3).alias("b")))
        assert found.where("component <> node - node % 3").isEmpty() and found.count() == 300
        found = simhash.materialise_small(found, "found")
        cores = spark.sparkContext.defaultParallelism
        assert len(found.inputFiles()) <= cores and found.count() == 300
        links = components(found.select(F.col("node").alias("a"), F.col("component").alias("b")))
        assert len(links.inputFiles()) <= cores
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def edited(text, share, seed):
    r = random.Random(seed)
    words = text.split()
    for i in r.sample(range(len(words)), max(1, int(share * len(words)))):
        words[i] = f"other{r.randrange(10**6)}"
    return " ".join(words)


def test_similar_texts_meet_and_others_do_not(make_docs):
    rows = []
    for k in range(30):
        text = prose(100 + k, 400)
        rows += [(10 * k, text), (10 * k + 1, edited(text, 0.01, k)), (10 * k + 2, edited(text, 0.015, k + 50)), (10 * k + 3, edited(text, 0.4, k))]
    got = {r.doc_id: r.component_id for r in similar_groups(make_docs(rows)).collect()}
    assert all(c in (d, d // 10 * 10, d // 10 * 10 + 1) for d, c in got.items())
    assert all(got[10 * k + 3] == 10 * k + 3 for k in range(30))
    assert sum(got[10 * k + j] == 10 * k for k in range(30) for j in (1, 2)) >= 57


def alike(rows, n=5):
    """Components of all pairs of similarity 0.8 and more, by the definition."""
    sets = {}
    for d, t in rows:
        words = t.lower().split()
        sets[d] = {" ".join(words[i : i + n]) for i in range(max(len(words) - n + 1, 1))}
    ids = sorted(sets)
    return group(ids, [(a, b) for k, b in enumerate(ids) for a in ids[:k] if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b])])


def own_words(r, n):
    return [f"w{r.randrange(10**9)}" for _ in range(n)]


def test_near_copies_inside_a_shared_passage(make_docs):
    r = random.Random(5)
    passage, rows = own_words(r, 60), []
    for k in range(400):
        own = own_words(r, 40)
        rows.append((k, " ".join(passage + own)))
        if k % 4 == 0:
            own[r.randrange(40)] = "changed"
            rows.append((1000 + k, " ".join(passage + own)))
    want = alike(rows)
    assert sum(c == d for d, c in want.items()) == 400
    assert {x.doc_id: x.component_id for x in similar_groups(make_docs(rows)).collect()} == want


def test_crowds_of_near_copies(make_docs, monkeypatch):
    r = random.Random(6)
    rows = []
    for g in range(3):
        text = " ".join(own_words(r, 90))
        rows += [(100 * g + k, edited(text, 0.005 + 0.04 * r.random(), 1000 * g + k)) for k in range(60)]
    want = alike(rows)
    assert 3 < len(set(want.values())) < 150
    for crowd, frequent in ((1, 0), (16, 1 << 20)):
        monkeypatch.setattr(simhash, "CROWD", crowd)
        monkeypatch.setattr(simhash, "FREQUENT", frequent)
        assert {x.doc_id: x.component_id for x in similar_groups(make_docs(rows)).collect()} == want, crowd


def test_links_are_verified_on_shingles(make_docs):
    r = random.Random(7)
    rows = []
    for k in range(150):  # similarity 0.65 to 0.9
        words = own_words(r, 104)
        rows.append((2 * k, " ".join(words)))
        for i in range(1 + k % 5):
            words[4 + 20 * i] = "changed"
        rows.append((2 * k + 1, " ".join(words)))
    want = alike(rows)
    assert sum(want[2 * k + 1] == 2 * k for k in range(150)) == 60
    assert {x.doc_id: x.component_id for x in similar_groups(make_docs(rows)).collect()} == want


def test_short_texts_meet_wherever_the_edit_is(make_docs):
    r = random.Random(8)
    rows = []
    for k in range(600):
        words = own_words(r, 49 + k % 32)
        rows.append((2 * k, " ".join(words)))
        words[r.randrange(len(words))] = "changed"
        rows.append((2 * k + 1, " ".join(words)))
    want = alike(rows)
    assert sum(want[2 * k + 1] == 2 * k for k in range(600)) == 600
    assert {x.doc_id: x.component_id for x in similar_groups(make_docs(rows)).collect()} == want


def signed(x):
    return x - (1 << 64) if x >> 63 else x


def test_similar_texts_are_looked_for_by_fingerprint_blocks(spark, monkeypatch):
    r = random.Random(11)
    prints = [r.getrandbits(64) for _ in range(200)]
    for x in prints[:100]:
        flipped = r.sample(range(64), r.randrange(15))
        prints.append(x ^ sum(1 << b for b in flipped))
    own = spark.createDataFrame([(i, signed(x), 100) for i, x in enumerate(prints)], "id long, sim long, size long")
    apart = {(i, j): (prints[i] ^ prints[j]).bit_count() for j in range(300) for i in range(j)}
    for agreeing in (2, 3):
        monkeypatch.setattr(simhash, "_agreeing", lambda n: agreeing)
        got = {(x.a, x.b) for x in simhash.fingerprint_pairs(own, 0.8).collect()}
        assert {p for p, n in apart.items() if n <= simhash.APART} <= got <= {p for p, n in apart.items() if n <= simhash.LOOSE}


def test_fingerprints_alone_find_near_copies(make_docs):
    """Without the second keys, so what is found is found by the fingerprints' blocks."""
    r = random.Random(12)
    rows = []
    for k in range(100):
        text = " ".join(own_words(r, 200))
        rows += [(10 * k, text), (10 * k + 1, edited(text, 0.005, k)), (10 * k + 2, edited(text, 0.4, k))]
    docs = make_docs(rows).select(F.col("doc_id").alias("id"), "text")
    shared = docs.sparkSession.sparkContext.broadcast(simhash.frequent_shingles(docs, 5, "id", "text"))
    prints = docs.mapInArrow(simhash._print_keys(5, 0.8, shared), simhash.PRINTS)
    words = {d: t.split() for d, t in rows}
    for x in prints.collect():
        held = [xxhash.xxh64_intdigest(" ".join(words[x.id][i : i + 5]).encode(), 42) for i in range(len(words[x.id]) - 4)]
        assert x.sim == signed(sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in held) > len(held)))
    prints = prints.withColumn("keys", F.array().cast("array<long>"))
    links = simhash.similar_links(prints, simhash._nodes(prints, 2), docs, 5, 0.8)
    got = {(x.a, x.b) for x in links.collect()}
    assert got <= {(10 * k, 10 * k + 1) for k in range(100)} and len(got) >= 95


def test_one_of_each_group_stays(make_docs):
    text = prose(9, 300)
    docs = make_docs([(5, text), (3, edited(text, 0.005, 1)), (8, prose(10, 300)), (None, text), (11, None), (12, " ")])
    out = drop_near_copies(docs)
    assert out.schema == docs.schema
    assert sorted(str(r.doc_id) for r in out.collect()) == ["11", "3", "8", "None"]


def test_empty(make_docs):
    assert near_groups(make_docs([])).count() == 0 and drop_near_copies(make_docs([])).count() == 0
    assert components(make_docs([]).select(F.col("doc_id").alias("a"), F.col("doc_id").alias("b"))).count() == 0
