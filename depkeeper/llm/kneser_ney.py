"""Quality classifier: an interpolated modified Kneser-Ney model over trusted text.

The model is of order 5 over bytes as they are, so it knows every script. N-grams
of trusted texts are counted by task and summed in shards by code; continuation
counts of the lower orders, discounts, back-off weights and interpolated
probabilities come from aggregates and joins of these tables, which grow with the
text and never meet in one place.

Documents are scored where they are, with what is surely decided there: of each
table the ``KNOWN`` most frequent entries, and a filter of fixed size that says
which n-grams no trusted text has. An n-gram that neither decides leaves its task,
once a document and code, and meets the tables in joins by code. A model within
``KNOWN`` entries is decided as a whole.

A document is kept if its perplexity is at most the threshold for its language and
length class (a power of two): a quantile of trusted documents' perplexities. One
of ``FOLDS`` trusted documents is kept out of training for that, so the threshold
is that of text the model has not seen. Classes of fewer than ``FEW`` such
documents take their language's median, and how far others exceed theirs. Quantiles are exact on perplexities
rounded to a thousandth of a bit, from one histogram; all documents count.

Defined results: a null, empty or shorter text than five bytes has no n-gram,
perplexity null, and is kept, as nothing speaks against it; a language without trusted documents (a null
one is a language) takes the threshold of all trusted documents; without any
trusted text nothing with n-grams is kept; a document is trusted if some label row says so;
repeated rows are scored each; an empty table gives an empty result; a single
trusted document, or ones that all fall out of training, both train and decide.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import materialise, text_chunks

ORDER = 5
#: Entries of each table that all tasks get.
KNOWN = 1 << 19
#: Slots of the filters of what is not among them; prime.
SLOTS = 8_388_593
#: One of so many trusted documents decides thresholds instead of being trained on.
FOLDS = 2
#: Documents below which a length class has no threshold of its own.
FEW = 200
#: Distinct n-grams that a task gathers before it merges its counts.
MERGE = 1 << 22


def _codes(data: np.ndarray, order: int = ORDER) -> np.ndarray:
    """The code of the n-gram that starts at each byte, last byte in the last digit."""
    n = len(data) - order + 1
    if n <= 0:
        return np.zeros(0, "i8")
    code = np.zeros(n, "i8")
    for k in range(order):
        code = (code << 8) | data[k : k + n]
    return code


def _inside(offsets: np.ndarray, order: int, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Which n-grams lie in one text, and how many each text has."""
    ok = np.ones(max(size - order + 1, 0), bool)
    for k in range(1, order):
        cut = offsets[1:-1] - k
        ok[cut[(cut >= 0) & (cut < len(ok))]] = False
    return ok, np.maximum(np.diff(offsets) - order + 1, 0)


def _summed(code: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(code, kind="stable")
    code, n = code[order], n[order]
    first = np.flatnonzero(np.concatenate([[True], code[1:] != code[:-1]])) if len(code) else np.zeros(0, "i8")
    return code[first], np.add.reduceat(n, first) if len(first) else n


def ngram_counts(texts: DataFrame, text_col: str = "text") -> DataFrame:
    """(code, n): each task's sums of its texts' n-grams, summed by code."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code, n = np.zeros(0, "i8"), np.zeros(0, "i8")
        for batch in batches:
            for _, _, data, offsets in text_chunks(batch.column(0)):
                found, times = np.unique(_codes(data)[_inside(offsets, ORDER, len(data))[0]], return_counts=True)
                code, n = _summed(np.concatenate([code, found]), np.concatenate([n, times]))
                if len(code) > MERGE:
                    yield pa.RecordBatch.from_arrays([pa.array(code), pa.array(n)], ["code", "n"])
                    code, n = code[:0], n[:0]
        yield pa.RecordBatch.from_arrays([pa.array(code), pa.array(n)], ["code", "n"])

    return texts.select(text_col).mapInArrow(run, "code long, n long").groupBy("code").agg(F.sum("n").alias("n"))


@dataclass
class Order:
    """probs: (code, n, logp) of the n-grams of one order; backs: (context, n, logb) of what their contexts leave to the order below."""

    probs: DataFrame
    backs: DataFrame


def _discounts(table: DataFrame) -> list[float]:
    n = table.agg(*(F.count(F.when(F.col("n") == i, 1)).alias(f"n{i}") for i in range(1, 5))).first()
    n1, n2, n3, n4 = (float(x) for x in n)
    y = n1 / (n1 + 2 * n2) if n1 + n2 else 0.5
    # Never 0, so that every context leaves something to the lower order.
    return [min(max(i - (i + 1) * y * b / a, 0.1), float(i)) if a else 0.5 for i, a, b in ((1, n1, n2), (2, n2, n3), (3, n3, n4))]


def train(texts: DataFrame, text_col: str = "text") -> list[Order] | None:
    """The model's tables for orders 1 to 5; None without an n-gram."""
    counts = [materialise(ngram_counts(texts, text_col), "ngram-counts")]
    if counts[0].isEmpty():
        return None
    for k in range(ORDER - 1, 0, -1):  # in how many contexts to the left an n-gram continues
        counts.append(materialise(counts[-1].groupBy((F.col("code") % (1 << 8 * k)).alias("code")).agg(F.count("*").alias("n")), "ngram-counts"))
    out: list[Order] = []
    for k, table in enumerate(reversed(counts), 1):
        cut = _discounts(table)
        discount = F.when(F.col("n") == 1, cut[0]).when(F.col("n") == 2, cut[1]).otherwise(cut[2])
        table = table.withColumn("context", F.shiftright("code", 8))
        sums = table.groupBy("context").agg(F.sum("n").alias("total"), F.sum(discount).alias("left")).select(F.col("context").alias("of"), "total", (F.col("left") / F.col("total")).alias("back"))
        sums = materialise(sums, "ngram-contexts")
        joined = table.join(sums, F.col("context") == F.col("of"))
        if k == 1:
            below = F.lit(1 / 256)
        else:
            lower = out[-1].probs.select(F.col("code").alias("suffix"), "logp")
            joined = joined.join(lower, F.col("code") % (1 << 8 * (k - 1)) == F.col("suffix"))
            below = F.pow(F.lit(2.0), "logp")
        probs = joined.select("code", "n", F.log2((F.col("n") - discount) / F.col("total") + F.col("back") * below).alias("logp"))
        out.append(Order(materialise(probs, "ngram-probabilities"), sums.select(F.col("of").alias("context"), F.col("total").alias("n"), F.log2("back").alias("logb"))))
    return out


@dataclass
class Known:
    """The most frequent entries of a table, and where others may be: None if these are all."""

    keys: np.ndarray
    values: np.ndarray
    others: np.ndarray | None

    @classmethod
    def of(cls, table: DataFrame, key: str, value: str, most: int) -> Known:
        rows = table.orderBy(F.desc("n"), key).select(F.col(key).alias("k"), F.col(value).alias("v")).limit(most + 1).toArrow()  # a fixed number
        keys, values = rows["k"].to_numpy()[:most], rows["v"].to_numpy()[:most].astype("f4")
        others = None
        if rows.num_rows > most:
            slot = F.col(key) % SLOTS
            words = table.groupBy(F.shiftright(slot, 5).cast("long").alias("w")).agg(F.bit_or(F.pow(F.lit(2.0), slot % 32).cast("long")).alias("b")).toArrow()  # SLOTS / 32 rows at most
            bits = np.zeros(SLOTS // 32 + 1, "u4")
            bits[words["w"].to_numpy()] = words["b"].to_numpy().astype("u4")
            others = bits
        return cls(keys, values, others)

    def slots(self) -> tuple[np.ndarray, np.ndarray, int]:
        """Keys and values in an open hash table of a power of two at most a quarter full."""
        bits = max(4, (4 * max(len(self.keys), 1) - 1).bit_length())
        held, values = np.full(1 << bits, -1, "i8"), np.zeros(1 << bits, "f4")
        todo = np.arange(len(self.keys))
        at = _slot(self.keys, bits)
        while len(todo):
            free = held[at[todo]] == -1
            held[at[todo[free]]] = self.keys[todo[free]]  # one of several takes it
            won = held[at[todo]] == self.keys[todo]
            values[at[todo[won]]] = self.values[todo[won]]
            todo = todo[~won]
            at[todo] = (at[todo] + 1) & ((1 << bits) - 1)
        return held, values, bits


def _slot(keys: np.ndarray, bits: int) -> np.ndarray:
    return ((keys.astype("u8") * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - bits)).astype("i8")


class Lookup:
    """Values by key, and of keys without one whether they may have one elsewhere."""

    def __init__(self, known: Known):
        self.held, self.values, self.bits = known.slots()
        self.others = known.others

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(values, found)."""
        at = _slot(keys, self.bits)
        held = self.held[at]
        found = held == keys
        out = np.where(found, self.values[at], np.float32(0))
        todo = np.flatnonzero(~found & (held != -1))
        where = at[todo]
        while len(todo):
            where = (where + 1) & ((1 << self.bits) - 1)
            held = self.held[where]
            hit = held == keys[todo]
            out[todo[hit]] = self.values[where[hit]]
            found[todo[hit]] = True
            go = ~hit & (held != -1)
            todo, where = todo[go], where[go]
        return out, found

    def may_have(self, keys: np.ndarray) -> np.ndarray:
        if self.others is None:
            return np.zeros(len(keys), bool)
        slot = keys % SLOTS
        return (self.others[slot >> 5] >> (slot & 31).astype("u4")) & np.uint32(1) == 1


_LOOKUPS: dict[str, list[tuple[Lookup, Lookup]]] = {}  # of this worker, by model


def _decide(tables: list[tuple[Lookup, Lookup]], code: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(log2 p of each n-gram's last byte, which ones are left open)."""
    total, open_ = np.zeros(len(code)), np.zeros(len(code), bool)
    todo = np.arange(len(code))
    for k in range(ORDER, 0, -1):
        probs, backs = tables[k - 1]
        own = code[todo] & ((1 << 8 * k) - 1)
        value, found = probs.find(own)
        total[todo] += value
        todo, own = todo[~found], own[~found]
        left = probs.may_have(own)
        context = own >> 8
        value, known = backs.find(context)
        left |= ~known & backs.may_have(context)
        total[todo] += value
        open_[todo[left]] = True
        todo = todo[~left]
        if not len(todo):
            break
    total[todo] -= 8  # a byte that no trusted text has
    return total, open_


def score(docs: DataFrame, model: list[Order] | None, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", known: int = KNOWN) -> DataFrame:
    """(doc_id, lang, n_grams, bits): bits is the mean of -log2 p over a text's n-grams, null for a text without; written."""
    tables = [(Known.of(o.probs, "code", "logp", known), Known.of(o.backs, "context", "logb", known)) for o in model or ()]
    whole = all(t.others is None for pair in tables for t in pair)
    shared = docs.sparkSession.sparkContext.broadcast([[(t.keys, t.values, t.others) for t in pair] for pair in tables])

    name = uuid.uuid4().hex

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if name not in _LOOKUPS:
            _LOOKUPS.clear()
            _LOOKUPS[name] = [(Lookup(Known(*p)), Lookup(Known(*b))) for p, b in shared.value]
        lookups = _LOOKUPS[name]
        for batch in batches:
            for a, b, data, offsets in text_chunks(batch.column(2), 1 << 20):
                ok, n = _inside(offsets, ORDER, len(data))
                code = _codes(data)[ok]
                logp, left = _decide(lookups, code) if lookups else (np.full(len(code), -8.0), np.zeros(len(code), bool))
                ends = np.concatenate([[0], np.cumsum(n)])
                spent = np.concatenate([[0.0], np.cumsum(np.where(left, 0, logp))])
                spent = spent[ends[1:]] - spent[ends[:-1]]
                rest = np.concatenate([[0], np.cumsum(left)])[ends].astype("i4")
                codes = pa.ListArray.from_arrays(pa.array(rest), pa.array(code[left]))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), batch.column(1).slice(a, b - a), pa.array(n), pa.array(spent), codes], ["doc_id", "lang", "n_grams", "spent", "codes"])

    schema = "doc_id long, lang string, n_grams long, spent double, codes array<long>"
    rows = docs.select(F.col(id_col).cast("long"), F.col(lang_col).alias("lang"), F.col(text_col)).mapInArrow(run, schema)
    if whole:
        rows = rows.drop("codes")
    else:
        rows = materialise(rows.withColumn("row", F.monotonically_increasing_id()), "half-scored")
        rows = _with_joined(rows, model)
    bits = F.when(F.col("n_grams") > 0, -F.col("spent") / F.col("n_grams"))
    return materialise(rows.select("doc_id", "lang", "n_grams", bits.alias("bits")), "perplexities")


def _with_joined(rows: DataFrame, model: list[Order]) -> DataFrame:
    """Adds what the open n-grams cost, from joins of their different codes with the tables."""
    each = materialise(rows.select("row", F.explode("codes").alias("code")).groupBy("row", "code").agg(F.count("*").alias("times")), "open-ngrams")
    found, value = each.select("code").distinct(), F.lit(-8.0)
    for k, o in enumerate(model, 1):
        suffix = F.col("code") % (1 << 8 * k)
        found = found.join(o.probs.select(F.col("code").alias(f"s{k}"), F.col("logp").alias(f"p{k}")), suffix == F.col(f"s{k}"), "left").drop(f"s{k}")
        found = found.join(o.backs.select(F.col("context").alias(f"c{k}"), F.col("logb").alias(f"b{k}")), F.shiftright(suffix, 8) == F.col(f"c{k}"), "left").drop(f"c{k}")
        value = F.coalesce(F.col(f"p{k}"), F.coalesce(F.col(f"b{k}"), F.lit(0.0)) + value)
    cost = each.join(found.select("code", value.alias("logp")), "code").groupBy("row").agg(F.sum(F.col("times") * F.col("logp")).alias("more"))
    return rows.drop("codes").join(cost, "row", "left").withColumn("spent", F.col("spent") + F.coalesce("more", F.lit(0.0)))


def _length_class() -> Column:
    return F.floor(F.log2(F.greatest("n_grams", F.lit(1)))).cast("int")


def _quantiles(rows: DataFrame, by: list[str], share: float, value: str = "bits") -> DataFrame:
    """(by, docs, limit): the least rounded value that this share of each group's rows does not exceed."""
    bins = rows.groupBy(*by, F.ceil(F.col(value) * 1000).cast("long").alias("bin")).agg(F.count("*").alias("n"))
    w = W.partitionBy(*by)  # some thousand bins each
    ranked = bins.withColumn("upto", F.sum("n").over(w.orderBy("bin"))).withColumn("docs", F.sum("n").over(w))
    return ranked.where(F.col("upto") >= share * F.col("docs")).groupBy(*by, "docs").agg((F.min("bin") / 1000).alias("limit"))


def _limits(rows: DataFrame, docs: DataFrame, share: float) -> DataFrame:
    """docs (lang, n_grams, bits) with limit_bits, from the rows that decide thresholds.

    Of the language and length class, if it has ``FEW`` rows; else the language's
    median and by how much that share of its length class in all languages, or of
    the language, or of all exceeds its language's median, whichever first has so many.
    """
    rows = materialise(rows.where("bits is not null").withColumn("size", _length_class()).withColumn("all", F.lit(0)), "thresholds")
    middle = materialise(_quantiles(rows, ["lang"], 0.5).select(F.col("lang").alias("of"), F.col("limit").alias("middle")), "medians")
    over = materialise(rows.join(middle, F.col("lang").eqNullSafe(F.col("of"))).withColumn("over", F.col("bits") - F.col("middle")).drop("of"), "deviations")
    own = _quantiles(rows, ["lang", "size"], share).where(F.col("docs") >= FEW).select(F.col("lang").alias("l1"), F.col("size").alias("s1"), F.col("limit").alias("own"))
    by_size = _quantiles(over, ["size"], share, "over").where(F.col("docs") >= FEW).select(F.col("size").alias("s2"), F.col("limit").alias("over_size"))
    by_lang = _quantiles(over, ["lang"], share, "over").where(F.col("docs") >= FEW).select(F.col("lang").alias("l3"), F.col("limit").alias("over_lang"))
    every = _quantiles(over, ["all"], share, "over").first()  # one number
    whole = _quantiles(rows, ["all"], share).first()
    lit = lambda x: F.lit(x.limit if x else None).cast("double")
    out = docs.withColumn("size", _length_class()).join(middle, F.col("lang").eqNullSafe(F.col("of")), "left")
    out = out.join(own, F.col("lang").eqNullSafe(F.col("l1")) & (F.col("size") == F.col("s1")), "left").join(by_size, F.col("size") == F.col("s2"), "left").join(by_lang, F.col("lang").eqNullSafe(F.col("l3")), "left")
    return out.withColumn("limit_bits", F.coalesce("own", F.col("middle") + F.coalesce("over_size", "over_lang", lit(every)), lit(whole)))


def classify(
    docs: DataFrame, labels: DataFrame, share: float = 0.99, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", trusted: str = "quality = 1", known: int = KNOWN,
) -> DataFrame:
    """One row per document: doc_id, lang, n_grams, perplexity, threshold, kept. share: the quantile of trusted documents."""
    ids = labels.where(trusted).select(F.col(id_col).cast("long").alias("trusted_id")).where("trusted_id is not null").distinct()
    held = F.pmod(F.xxhash64("trusted_id"), F.lit(FOLDS)) == 0
    counts = ids.agg(F.count(F.when(held, 1)).alias("out"), F.count(F.when(~held, 1)).alias("within")).first()
    apart = counts.out > 0 and counts.within > 0
    texts = docs.select(F.col(id_col).cast("long").alias("key"), F.col(text_col).alias("text"))
    # Labels grow with the corpus: a merge join at every size.
    model = train(texts.join((ids.where(~held) if apart else ids).hint("merge"), F.col("key") == F.col("trusted_id"), "left_semi"))
    scored = score(docs, model, id_col, text_col, lang_col, known)
    rows = _limits(scored.join(ids.where(held) if apart else ids, F.col("doc_id") == F.col("trusted_id"), "left_semi"), scored, share)
    limit = F.col("limit_bits")
    return rows.select(
        "doc_id", "lang", "n_grams", F.pow(F.lit(2.0), "bits").alias("perplexity"), F.pow(F.lit(2.0), limit).alias("threshold"), (F.col("bits").isNull() | F.coalesce(F.col("bits") <= limit, F.lit(False))).alias("kept")
    )
