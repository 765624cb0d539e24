"""SimHash near-dedup by pigeonhole blocks.

Fingerprint: a bit is 1 if it is set in over half the hashes of a text's word
shingles (XXH64, seed 42, of the lower-cased shingle). Equal fingerprints fall
together first, so copies cost one row. Then fingerprints are split into blocks
such that any close pair shares some of them; fingerprints are joined on these
blocks, the Hamming distance is verified, and the links' components are the
groups.

A block that very many different fingerprints share is not joined with itself.
With up to two differing bits, two fingerprints are close exactly if some
64-bit value is at most one bit from both; so each fingerprint of such a block
names its 65 values, and those that name the same value (65 at most) link to the
least of them. That is exact and linear in the group.

``near_groups`` has the exact search for up to two bits. ``similar_groups`` finds
texts whose sets of shingles have a similarity (shared over all) of 0.8 and more.
Here too the fingerprints (of the set) are split into blocks, such that any two
within ``APART`` bits share a key; pairs that share one and are within ``LOOSE``
bits are candidates. A candidate pair whose numbers of shingles by ``SLICES``
ranges of hashes differ by more than similar texts can is dropped; the rest is
verified on the shingles' 64-bit hashes. Texts of a key that more than ``CROWD``
share meet its hubs only. The links' components are known from then on.

Fingerprints of similar texts may still differ in more bits, so the same search is
completed: a text's second keys are the first of its shingles in an order common
to all texts, frequent shingles last, so many that two similar texts share a key
whatever their length and wherever their edits are. Only pairs that the
fingerprints left in different components are compared. Which shingles are
frequent is estimated from a sample; any order finds every pair, a good one keeps
shared passages out of the keys.

All such pairs of a key that up to ``CROWD`` different texts share are compared.
The texts of a larger one meet four hubs first; what is then apart is compared
with the texts of the key in other components, so no link between components is
lost and a large group of near copies costs work linear in it. A text's keys that
no other text has are not shared with any partner; their number says which texts,
and which pairs, of a large key cannot be similar, so texts with much of their own
around a shared passage are not compared with each other.

Defined results: a null text counts as empty; a text without words has the
fingerprint zero and links like any other; a text with fewer words than a shingle
is one shingle; rows that repeat an id are one document; a null id has no group;
an empty table gives an empty result; columns other than id and text are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import drop_table, giving_back, materialise, materialise_small, mix64, spare_names, text_chunks

#: A block that more different fingerprints share is split up instead of joined with itself.
HOT_BLOCK = 64
#: Different texts that share a key, up to which all pairs are compared at once.
CROWD = 16
#: Texts of a larger key that all its others are compared with first.
HUBS = 4
#: Differing bits up to which two fingerprints surely share a key when similar texts are looked for.
APART = 6
#: Differing bits up to which fingerprints that share a key make a candidate; 15 % of 64 is what texts of similarity 0.8 differ by on average.
LOOSE = 12
#: Ranges of hashes by which the shingles of candidates are counted before they are compared; changes the work, never the result.
SLICES = 128
#: A text's marks, which stand for its set of shingles, the set's fingerprint and size, the second keys and the numbers of shingles by slice.
PRINTS = "id long, f0 long, f1 long, sim long, size long, keys array<long>, slices array<int>"
#: Of so many documents one is counted for the frequent shingles.
SAMPLE = 16
#: Frequent shingles that are told apart, the most frequent ones; this and SAMPLE change the work, never the result.
FREQUENT = 1 << 20


def shingle_hashes(text: bytes, width: int) -> np.ndarray:
    """Hashes of the shingles of an ASCII-lower-cased text, repeats included; empty for a text without words."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, "u8")
    shingles = [b" ".join(words)] if len(words) < width else map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False))
    digest = xxhash.xxh64_intdigest
    return np.array([digest(s, 42) for s in shingles], "u8")


def simhash(hashes: np.ndarray, lanes: int = 1) -> bytes:
    """The fingerprint, 64 bits a lane; lanes after the first scramble each hash anew. Big-endian, first lane first."""
    out = []
    for lane in range(lanes):
        h = hashes if lane == 0 else mix64(hashes + np.uint64(lane * 0x9E3779B97F4A7C15 & (2**64 - 1)))
        ones = np.zeros(64, "i8")
        for at in range(0, len(h), 1 << 16):
            ones += np.unpackbits(h[at : at + (1 << 16)].astype(">u8").view("u1").reshape(-1, 8), axis=1).sum(0, dtype="i8")
        out.append(np.packbits(2 * ones > len(h)).tobytes())
    return b"".join(out)


def _print(width: int, lanes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, data, offsets in text_chunks(batch.column(1)):
                raw = data.tobytes()
                prints = b"".join(simhash(shingle_hashes(raw[s:e], width), lanes) for s, e in zip(offsets[:-1], offsets[1:], strict=True))
                lane = np.frombuffer(prints, ">u8").astype("i8").reshape(-1, lanes)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), *(pa.array(np.ascontiguousarray(lane[:, i])) for i in range(lanes))], ["id", *_lanes(lanes)])

    return run


def _lanes(n: int) -> list[str]:
    return [f"f{i}" for i in range(n)]


def fingerprints(docs: DataFrame, shingle: int = 3, lanes: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, f0, f1, ...): a long for each 64 bits of the fingerprint."""
    schema = "id long, " + ", ".join(f"{c} long" for c in _lanes(lanes))
    return docs.select(F.col(id_col).cast("long"), F.col(text_col)).mapInArrow(_print(shingle, lanes), schema)


def _nodes(prints: DataFrame, lanes: int) -> DataFrame:
    """One row for each different fingerprint: its least document stands for all."""
    return prints.groupBy(*_lanes(lanes)).agg(F.min("id").alias("node")).where("node is not null")


def _distance(lanes: int) -> Column:
    return reduce(lambda x, y: x + y, (F.bit_count(F.col(f"a.{c}").bitwiseXOR(F.col(f"b.{c}"))) for c in _lanes(lanes)))


def _block_keys(blocks: int, agreeing: int, col: str = "f0") -> list[Column]:
    """A 64-bit fingerprint's keys: each choice of as many blocks as a close pair surely has in common."""
    size = 64 // blocks
    part = lambda i: ((1 << (size if i < blocks - 1 else 64 - size * (blocks - 1))) - 1) << (size * i)
    signed = lambda m: m - (1 << 64) if m >= 1 << 63 else m
    return [F.col(col).bitwiseAND(F.lit(signed(sum(map(part, chosen)))).cast("long")) for chosen in combinations(range(blocks), agreeing)]


def _keyed(nodes: DataFrame, keys: list[Column]) -> DataFrame:
    return nodes.select("*", F.posexplode(F.array(*keys)).alias("block", "key"))


def _groups(prints: DataFrame, nodes: DataFrame, links: DataFrame, lanes: int) -> DataFrame:
    from .components import components

    group = components(links)
    named = nodes.join(group, "node", "left").select(*_lanes(lanes), F.coalesce("component", "node").alias("component_id"))
    return prints.join(named, _lanes(lanes), "left")


def close_links(nodes: DataFrame, distance: int = 2, blocks: int = 4, hot: int = HOT_BLOCK) -> DataFrame:
    """(a, b) nodes that connect just the documents whose 64-bit fingerprints are within ``distance`` (2 at most) of each other."""
    if not 0 <= distance <= 2:
        raise ValueError("the exact search is for up to two differing bits")
    keyed = materialise(_keyed(nodes, _block_keys(blocks, blocks - distance)), "simhash-blocks")
    sizes = materialise_small(keyed.groupBy("block", "key").agg(F.count("*").alias("n")).where("n > 1"), "simhash-sizes")
    cold = keyed.join(sizes.where(F.col("n") <= hot), ["block", "key"]).select("block", "key", "f0", "node")
    met = cold.alias("a").join(cold.alias("b"), ["block", "key"]).where((F.col("a.node") < F.col("b.node")) & (_distance(1) <= distance))
    pairs = met.select(F.col("a.node").alias("a"), F.col("b.node").alias("b"))
    crowd = keyed.join(sizes.where(F.col("n") > hot), ["block", "key"]).select("f0", "node").distinct()
    values = [F.col("f0")] + [F.col("f0").bitwiseXOR(F.shiftleft(F.lit(1).cast("long"), i)) for i in range(64)]
    named = crowd.select(F.struct("node", "f0").alias("member"), F.explode(F.array(*values)).alias("value"))
    shared = named.groupBy("value").agg(F.collect_set("member").alias("members")).where(F.size("members") > 1)  # 65 members at most
    if distance == 2:
        stars = shared.select(F.explode("members.node").alias("b"), F.array_min("members.node").alias("a")).where("a <> b")
    else:
        two = shared.select("members", F.explode("members").alias("a")).select("a", F.explode("members").alias("b")).where("a.node < b.node")
        stars = two.where(F.bit_count(F.col("a.f0").bitwiseXOR(F.col("b.f0"))) <= distance).select(F.col("b.node").alias("b"), F.col("a.node").alias("a"))
    return pairs.unionByName(stars)


def near_groups(docs: DataFrame, shingle: int = 3, distance: int = 2, blocks: int = 4, hot: int = HOT_BLOCK, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, fingerprint (16 hex digits), component_id."""
    prints = materialise(fingerprints(docs, shingle, 1, id_col, text_col), "simhash")
    nodes = materialise_small(_nodes(prints, 1), "simhash-nodes")
    found = _groups(prints, nodes, close_links(nodes, distance, blocks, hot), 1)
    return found.select(F.col("id").alias("doc_id"), F.lpad(F.lower(F.hex("f0")), 16, "0").alias("fingerprint"), F.when(F.col("id").isNotNull(), F.col("component_id")).alias("component_id"))


def _counted(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, _, data, offsets in text_chunks(batch.column(0)):
                raw = data.tobytes()
                sets = [np.unique(shingle_hashes(raw[s:e], width)) for s, e in zip(offsets[:-1], offsets[1:], strict=True)]
                h, n = np.unique(np.concatenate(sets), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(h.view("i8")), pa.array(n)], ["h", "n"])

    return giving_back(run)


def frequent_shingles(docs: DataFrame, width: int, id_col: str, text_col: str) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of shingles that several documents of a sample hold, sorted, and the rank of each, rare ones first."""
    sample = docs.where(F.pmod(F.xxhash64(F.col(id_col).cast("long")), F.lit(SAMPLE)) == 0).select(text_col)
    counts = sample.mapInArrow(_counted(width), "h long, n long").groupBy("h").agg(F.sum("n").alias("n")).where("n > 2")
    rows = counts.orderBy(F.desc("n"), "h").limit(FREQUENT).toArrow()
    h = rows["h"].to_numpy().view("u8")
    order = np.argsort(h)
    return h[order], (len(h) - order).astype("i8")


def _needed(n: int, similarity: float) -> int:
    """Shingles that a text of n has in common with any text that is similar to it, at least."""
    return int(np.ceil(similarity * n - 1e-9))


def _first(h: np.ndarray, similarity: float, frequent: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """The keys of a set of shingles: all but the last ones, of which there are too few for all that similar texts share."""
    take = min(len(h) - _needed(len(h), similarity) + 1, len(h))
    if not len(frequent):
        return h[:take]
    at = np.minimum(np.searchsorted(frequent, h), len(frequent) - 1)
    hot = frequent[at] == h
    order = np.lexsort((h, np.where(hot, rank[at], 0)))
    return h[order[:take]]


def _print_keys(width: int, similarity: float, shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        frequent, rank = shared.value
        for batch in batches:
            for a, b, data, offsets in text_chunks(batch.column(1)):
                raw = data.tobytes()
                marks, sims, sizes, keys, slices = [], [], [], [], []
                for s, e in zip(offsets[:-1], offsets[1:], strict=True):
                    h = np.unique(shingle_hashes(raw[s:e], width))
                    marks.append([mix64(h).sum(dtype="u8"), mix64(h ^ np.uint64(0xA0761D6478BD642F)).sum(dtype="u8")])
                    sims.append(simhash(h))
                    sizes.append(len(h))
                    keys.append(_first(h, similarity, frequent, rank))
                    slices.append(np.bincount((h >> np.uint64(32)).astype("i8") * SLICES >> 32, minlength=SLICES))
                mark = np.array(marks, "u8").view("i8").reshape(-1, 2)
                ends = np.cumsum([0, *map(len, keys)]).astype("i4")
                listed = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(keys).view("i8")))
                cols = [batch.column(0).slice(a, b - a), *(pa.array(np.ascontiguousarray(mark[:, i])) for i in range(2)), pa.array(np.frombuffer(b"".join(sims), ">u8").astype("i8")), pa.array(sizes, pa.int64()), listed]
                counted = pa.ListArray.from_arrays(pa.array(np.arange(len(sizes) + 1, dtype="i4") * SLICES), pa.array(np.concatenate(slices).astype("i4")))
                yield pa.RecordBatch.from_arrays([*cols, counted], ["id", "f0", "f1", "sim", "size", "keys", "slices"])

    return giving_back(run)


def _shingle_sets(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, data, offsets in text_chunks(batch.column(1)):
                raw = data.tobytes()
                sets = [np.unique(shingle_hashes(raw[s:e], width)) for s, e in zip(offsets[:-1], offsets[1:], strict=True)]
                ends = np.cumsum([0, *map(len, sets)]).astype("i4")
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(sets).view("i8")))], ["node", "held"])

    return giving_back(run)


def _may_be_similar(size_a: str, size_b: str, slices_a: str, slices_b: str, similarity: float) -> Column:
    """Whether numbers of shingles by slice differ by no more than those of similar texts: each difference is a shingle that one lacks."""
    differ = F.aggregate(F.zip_with(slices_a, slices_b, lambda x, y: F.abs(x - y)), F.lit(0), lambda n, x: n + x)
    return differ * (1 + similarity) <= (F.col(size_a) + F.col(size_b)) * (1 - similarity) + 1e-6


def possible(pairs: DataFrame, own: DataFrame, similarity: float) -> DataFrame:
    """The pairs (a, b) whose numbers of shingles by slice do not differ by more than similar texts may; written."""
    side = lambda name: own.select(F.col("id").alias(name), F.col("size").alias(f"size_{name}"), F.col("slices").alias(f"slices_{name}"))
    may = _may_be_similar("size_a", "size_b", "slices_a", "slices_b", similarity)
    return materialise_small(pairs.join(side("a"), "a").join(side("b"), "b").where(may).select("a", "b").distinct(), "simhash-possible")


def verified(pairs: DataFrame, texts: DataFrame, own: DataFrame, width: int, similarity: float) -> DataFrame:
    """The pairs (a, b) whose texts' shingles are similar, from texts (id, text) and own (id, size, slices); written, as its sets are deleted."""
    pairs = possible(pairs, own, similarity)
    nodes = materialise_small(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "simhash-candidates")  # a known size: few are broadcast
    sets = materialise(texts.join(nodes, F.col("id") == F.col("node"), "left_semi").mapInArrow(_shingle_sets(width), "node long, held array<long>"), "simhash-shingles")
    both = pairs.join(sets.select(F.col("node").alias("a"), F.col("held").alias("held_a")), "a").join(sets.select(F.col("node").alias("b"), F.col("held").alias("held_b")), "b")
    common = F.size(F.array_intersect("held_a", "held_b"))
    links = materialise_small(both.where(common * (1 + similarity) >= similarity * (F.size("held_a") + F.size("held_b")) - 1e-9).select("a", "b").distinct(), "simhash-links")
    drop_table(sets)
    return links


def _sized(a: str, b: str, similarity: float) -> Column:
    """Whether two sizes allow the similarity."""
    return F.least(a, b) >= similarity * F.greatest(a, b) - 1e-9


def _room(size: str, lone: str, others: Column | str, similarity: float) -> Column:
    """Whether a text of that many lone keys, which it shares with none, can be similar to one of so many ``others``."""
    return F.col(size) * (1 - similarity) + 1e-6 >= F.col(lone) + similarity * (F.col(others) if isinstance(others, str) else others)


def _agreeing(n: int) -> int:
    """Blocks in a key of one of n fingerprints: so many bits that unrelated ones seldom share it."""
    agreeing = 2
    while agreeing < 8 and 64 // (agreeing + APART) * agreeing + 3 < np.log2(max(n, 1)):
        agreeing += 1
    return agreeing


def fingerprint_pairs(own: DataFrame, similarity: float, distance: int = LOOSE) -> DataFrame:
    """(a, b) whose fingerprints, from own (id, sim, size), share a key of blocks and are within ``distance``.

    All pairs within ``APART`` are there, but where more than ``CROWD`` share a key: there pairs with its hubs are.
    """
    agreeing = _agreeing(own.count())
    nodes = own.select(F.col("id").alias("node"), "sim", "size")
    keyed = nodes.select(F.struct("node", "sim", "size").alias("member"), F.posexplode(F.array(*_block_keys(agreeing + APART, agreeing, "sim"))).alias("block", "key"))
    counts = keyed.groupBy("block", "key").agg(F.count("*").alias("n"), F.min("member").alias("least"), F.min(F.struct(F.xxhash64("member.node"), "member")).getField("member").alias("drawn")).where("n > 1")
    shared = materialise(keyed.join(counts, ["block", "key"]), "simhash-blocks")
    few = shared.where(F.col("n") <= CROWD).select("block", "key", "member")
    met = few.select("block", "key", F.col("member").alias("x")).join(few.select("block", "key", F.col("member").alias("y")), ["block", "key"]).where("x.node < y.node").select("x", "y")
    star = shared.where(F.col("n") > CROWD).select(F.col("member").alias("x"), F.explode(F.array_distinct(F.array("least", "drawn"))).alias("y")).where("x.node <> y.node")
    close = F.bit_count(F.col("x.sim").bitwiseXOR(F.col("y.sim"))) <= distance
    found = met.unionByName(star).where(close & _sized("x.size", "y.size", similarity))
    pairs = materialise_small(found.select(F.least("x.node", "y.node").alias("a"), F.greatest("x.node", "y.node").alias("b")).distinct(), "simhash-close")
    drop_table(shared)
    return pairs


def fingerprint_links(own: DataFrame, texts: DataFrame, width: int, similarity: float) -> DataFrame:
    """(a, b) nodes of similar shingles that their fingerprints' blocks find."""
    return verified(fingerprint_pairs(own, similarity), texts, own, width, similarity)


def similar_links(prints: DataFrame, nodes: DataFrame, texts: DataFrame, width: int, similarity: float) -> DataFrame:
    """(a, b) nodes of similar shingles whose components are those of all similar pairs."""
    from .components import components

    own = prints.join(nodes.select("node"), F.col("id") == F.col("node"), "left_semi")
    links = fingerprint_links(own, texts, width, similarity)
    found = materialise_small(components(links), "simhash-found")
    keyed = own.select(F.explode("keys").alias("key"), F.col("id").alias("node"), "size")
    counts = keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    met = keyed.join(counts, "key")  # a join, not a window: a key that very many share is split
    members = materialise(met.join(found, "node", "left").withColumn("component", F.coalesce("component", "node")), "simhash-keys")
    few, crowd = members.where(F.col("n") <= CROWD), members.where(F.col("n") > CROWD)
    met = few.alias("x").join(few.alias("y"), "key").where((F.col("x.node") < F.col("y.node")) & (F.col("x.component") != F.col("y.component")) & _sized("x.size", "y.size", similarity))
    pairs = met.select(F.col("x.node").alias("a"), F.col("y.node").alias("b"))
    crowded = not crowd.isEmpty()
    if crowded:
        taken = F.least(F.col("size") - F.ceil(F.col("size") * similarity - 1e-9) + 1, "size")
        shared = members.groupBy("node").agg(F.count("*").alias("shared"))
        crowd = crowd.distinct().join(shared, "node").select("key", "node", "size", "component", F.greatest(taken - F.col("shared"), F.lit(0)).alias("lone"))
        crowd = materialise_small(crowd, "simhash-crowds")
        least = crowd.groupBy("key").agg(F.min("lone").alias("least"))
        crowd = crowd.join(least, "key").where(_room("size", "lone", "least", similarity)).drop("least")
        hub = F.struct("node", "size", "component").alias("hub")
        drawn = [F.min(F.struct(F.xxhash64("node", F.lit(i)), hub)).getField("hub") for i in range(HUBS - 2)]
        bare = F.min(F.struct("lone", hub)).getField("hub")
        hubs = crowd.groupBy("key").agg(F.array_distinct(F.array(F.min(hub), bare, *drawn)).alias("hubs"))
        star = crowd.join(hubs, "key").select("node", "size", "component", F.explode("hubs").alias("hub")).where((F.col("component") != F.col("hub.component")) & _sized("size", "hub.size", similarity))
        pairs = pairs.unionByName(star.select(F.least("node", "hub.node").alias("a"), F.greatest("node", "hub.node").alias("b")))
    pairs = materialise_small(pairs.distinct(), "simhash-pairs")
    links = materialise_small(links.unionByName(verified(pairs, texts, own, width, similarity)), "simhash-links")
    if not crowded:
        return links
    slices = own.select(F.col("id").alias("node"), "slices").dropDuplicates(["node"])
    placed = crowd.drop("component").join(components(links), "node", "left").withColumn("component", F.coalesce("component", "node")).join(slices, "node")
    placed = materialise(placed, "simhash-placed")
    largest = placed.groupBy("key", "component").agg(F.count("*").alias("n")).groupBy("key").agg(F.max_by("component", F.struct("n", "component")).alias("largest"))
    apart = placed.join(largest, "key").where("component <> largest")
    room = _room("x.size", "x.lone", "y.lone", similarity) & _room("y.size", "y.lone", "x.lone", similarity) & _may_be_similar("x.size", "y.size", "x.slices", "y.slices", similarity)
    met = apart.alias("x").join(placed.alias("y"), "key").where((F.col("x.component") != F.col("y.component")) & _sized("x.size", "y.size", similarity) & room)
    rest = met.select(F.least("x.node", "y.node").alias("a"), F.greatest("x.node", "y.node").alias("b")).distinct()
    rest = materialise_small(rest.join(pairs, ["a", "b"], "left_anti"), "simhash-rest")
    return links.unionByName(verified(rest, texts, own, width, similarity))


def similar_groups(docs: DataFrame, shingle: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, component_id; texts link if their shingles' similarity is at least this."""
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    shared = docs.sparkSession.sparkContext.broadcast(frequent_shingles(docs, shingle, id_col, text_col))
    prints = materialise(texts.mapInArrow(_print_keys(shingle, similarity, shared), PRINTS), "simhash")
    nodes = materialise_small(_nodes(prints, 2), "simhash-nodes")  # f0 and f1 stand for the set of shingles
    found = _groups(prints.drop("sim", "size", "keys", "slices"), nodes, similar_links(prints, nodes, texts, shingle, similarity), 2)
    return found.select(F.col("id").alias("doc_id"), "component_id")


def drop_near_copies(docs: DataFrame, shingle: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows whose document has the least id of its group, with their columns as they were; rows without an id stay."""
    own, group = spare_names(docs, "near_id", "near_group")
    gone = similar_groups(docs, shingle, similarity, id_col=id_col, text_col=text_col).where("doc_id <> component_id").select(F.col("doc_id").alias(own)).distinct()
    return docs.join(gone, F.col(id_col).cast("long") == F.col(own), "left_anti")
