"""Validation of dependencies and comparison of rows on encoded tables, in DataFrame functions.

A level's candidates are validated in one job: each row offers its key for every
left side, a partial and a final aggregate keep the least and greatest code of
each right side by key, and a group where they differ proves a violation. The
aggregate is combined before the shuffle, so a value that most rows share costs
one row a task.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..covers import Fd, bits
from ..engines import LocalEngine
from ..relation import RelationSpec

#: Left sides that one job validates; more are dealt into several jobs.
GROUPS_A_JOB = 48

Witness = tuple[int, int]


def holds(df: DataFrame, lhs: list[str], rhs: str) -> bool:
    """Whether lhs -> rhs holds, by definition: no group of equal lhs has two values of rhs; null is a value."""
    value = F.struct(F.col(rhs).isNull().alias("n"), F.col(rhs).alias("v"))
    differs = ~F.min(value).eqNullSafe(F.max(value))
    return df.groupBy(*(F.col(c).alias(f"_{c}") for c in lhs)).agg(differs.alias("_differs")).where("_differs").isEmpty()


def refines(encoded: DataFrame, lhs: int, rhs: int, m: int) -> bool:
    """The same from the number of clusters: adding the right side must not split any."""
    by = lambda mask: [f"c{i}" for i in bits(mask)]
    n = lambda mask: encoded.select(*by(mask)).distinct().count() if mask else min(1, encoded.limit(1).count())
    return n(lhs) == n(lhs | 1 << rhs)


def _keys(lhs_list: list[int]) -> Column:
    """Structs (at, key) of a row's codes for every left side."""
    return F.array(*(F.struct(F.lit(k).alias("at"), F.array(*(F.col(f"c{i}").cast("long") for i in bits(lhs))).cast("array<bigint>").alias("key")) for k, lhs in enumerate(lhs_list)))


def touched_keys(delta: DataFrame, lhs_list: list[int]) -> DataFrame:
    """(at, key) of the new rows, once each."""
    return delta.select(F.inline(_keys(lhs_list))).distinct()


def touched_clusters(encoded: DataFrame, attr: int, first_new: int) -> DataFrame:
    """Codes of the clusters whose last row id is new."""
    return encoded.groupBy(F.col(f"c{attr}").alias("code")).agg(F.max("rid").alias("max_rid")).where(F.col("max_rid") >= first_new).select("code")


def restrict_to_pivot(encoded: DataFrame, attr: int, first_new: int) -> DataFrame:
    """The rows in clusters of one column that hold a new row."""
    hit = touched_clusters(encoded.select("rid", f"c{attr}"), attr, first_new).withColumnRenamed("code", "_code")
    return encoded.join(hit, F.col(f"c{attr}").eqNullSafe(F.col("_code")), "left_semi")


#: Codes of a touched column that are sent to all tasks; more meet the rows in a join.
TOUCHED_CODES = 1_000_000


def touched_rows(encoded: DataFrame, lhs_list: list[int], first_new: int) -> tuple[DataFrame, list[str | None]]:
    """The rows in touched clusters of any left side's pivot, with a flag a pivot, and each left side's flag (None for the empty one, which every row touches).

    A left side's pivot is the column in which the new rows have the most
    different codes, so that its touched clusters are small. Rows are dropped by
    plain columns, before they are multiplied by left sides.
    """
    new = encoded.where(F.col("rid") >= first_new)
    used = sorted({i for lhs in lhs_list for i in bits(lhs)})
    row = new.agg(*(F.count_distinct(f"c{i}").alias(f"n{i}") for i in used)).first() if used else None
    pivots = [max(bits(lhs), key=lambda i: (row[f"n{i}"], -i)) if lhs else None for lhs in lhs_list]
    rows = encoded
    for i in sorted({p for p in pivots if p is not None}):
        codes = new.select(F.col(f"c{i}").alias("_code")).distinct().withColumn(f"t{i}", F.lit(True))
        codes = F.broadcast(codes) if row[f"n{i}"] <= TOUCHED_CODES else codes
        rows = rows.join(codes, F.col(f"c{i}").eqNullSafe(F.col("_code")), "left").drop("_code")
    flags = [None if p is None else f"t{p}" for p in pivots]
    if all(flags):
        rows = rows.where(F.coalesce(*sorted(set(flags))))
    return rows, flags


def violations(encoded: DataFrame, cands: dict[int, int], first_new: int | None = None, prune: str = "key") -> DataFrame:
    """(at, rhs, rid_a, rid_b): a violating pair for each candidate that fails, ``at`` numbering the left sides in order.

    cands: left side -> mask of right sides. first_new: only groups with a row
    from there on can fail. prune: "pivot" keeps rows in touched clusters of each
    left side's pivot, "key" of these only rows whose whole key occurs in a new
    row, "none" all.
    """
    if prune not in ("key", "pivot", "none"):
        raise ValueError(f"no such pruning: {prune}")
    lhs_list = list(cands)
    rhs = sorted({r for mask in cands.values() for r in bits(mask)})
    asked = [F.array(*map(F.lit, (k for k, x in enumerate(lhs_list) if cands[x] >> r & 1))).cast("array<int>") for r in rhs]
    source, keys = encoded, _keys(lhs_list)
    if first_new is not None and prune != "none":
        source, flags = touched_rows(encoded, lhs_list, first_new)
        hit = F.array(*(F.lit(True) if f is None else F.coalesce(F.col(f), F.lit(False)) for f in flags))
        keys = F.filter(keys, lambda k: F.element_at(hit, k["at"] + 1))
    rows = source.select("rid", *(F.col(f"c{r}").alias(f"v{r}") for r in rhs), F.explode(keys).alias("k")).select("rid", *(f"v{r}" for r in rhs), "k.at", "k.key")
    if first_new is not None and prune == "key":
        rows = rows.join(touched_keys(encoded.where(F.col("rid") >= first_new), lhs_list), ["at", "key"], "left_semi")
    aggs = [f(f"v{r}").alias(f"{n}{r}") for r in rhs for n, f in (("lo", F.min), ("hi", F.max))]
    aggs += [f("rid", f"v{r}").alias(f"{n}{r}") for r in rhs for n, f in (("a", F.min_by), ("b", F.max_by))]
    groups = rows.groupBy("at", "key").agg(*aggs)
    bad = F.filter(
        F.array(*(F.when((F.col(f"lo{r}") < F.col(f"hi{r}")) & F.array_contains(ask, F.col("at")), F.struct(F.lit(r).alias("rhs"), F.col(f"a{r}").alias("rid_a"), F.col(f"b{r}").alias("rid_b"))) for r, ask in zip(rhs, asked, strict=True))),
        lambda x: x.isNotNull(),
    )
    found = groups.select("at", bad.alias("bad")).where(F.size("bad") > 0).select("at", F.inline("bad"))
    pair = F.min(F.struct("rid_a", "rid_b"))
    return found.groupBy("at", "rhs").agg(pair.alias("p")).select("at", "rhs", "p.rid_a", "p.rid_b")


def check_level(encoded: DataFrame, cands: dict[int, int], first_new: int | None = None, prune: str = "key", groups_a_job: int = GROUPS_A_JOB) -> dict[Fd, Witness]:
    """The candidates that fail, each with a violating pair of row ids."""
    out: dict[Fd, Witness] = {}
    todo = list(cands)
    for k in range(0, len(todo), groups_a_job):
        part = {x: cands[x] for x in todo[k : k + groups_a_job]}
        lhs_list = list(part)
        for row in violations(encoded, part, first_new, prune).collect():  # a row a candidate at most
            out[lhs_list[row.at], row.rhs] = (row.rid_a, row.rid_b)
    return out


def _within_parts(m: int, cands: dict[int, int]):
    """Violations among a task's rows (rid, c0, ...): each left side in turn, in numpy."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = [b for b in batches if b.num_rows]
        if not batches:
            return
        rows = pa.Table.from_batches(batches)
        codes, widths = np.empty((m, rows.num_rows), "i4"), []
        for i in range(m):
            values, codes[i] = np.unique(rows[f"c{i}"].to_numpy(), return_inverse=True)
            widths.append(len(values))
        part = LocalEngine.of_codes(RelationSpec("part", tuple(f"c{i}" for i in range(m))), codes.T, widths)
        part.remember = False
        at, rid = {lhs: k for k, lhs in enumerate(cands)}, rows["rid"].to_numpy()
        found = [(at[lhs], rhs, int(rid[a]), int(rid[b])) for (lhs, rhs), (a, b) in part.check(cands).items()]
        if found:
            cols = list(zip(*found, strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int32(), pa.int64(), pa.int64()), strict=True)], ["at", "rhs", "rid_a", "rid_b"])

    return run


def check_dealt(dealt: DataFrame, m: int, cands: dict[int, int]) -> dict[Fd, Witness]:
    """``check_level`` for left sides that all hold the column by which the rows (rid, c0, ...) are dealt to partitions: no group is split, so nothing is shuffled."""
    found = dealt.mapInArrow(_within_parts(m, cands), "at int, rhs int, rid_a long, rid_b long")
    pairs = found.groupBy("at", "rhs").agg(F.min(F.struct("rid_a", "rid_b")).alias("p")).select("at", "rhs", "p.rid_a", "p.rid_b")
    lhs_list = list(cands)
    return {(lhs_list[r.at], r.rhs): (r.rid_a, r.rid_b) for r in pairs.collect()}  # a row a candidate at most


class KeysAhead:
    """Which rows have keys that wanted rows have, for several left sides at once.

    Keys are numbered column by column among the wanted rows' codes, so they are
    told apart exactly. ``pick`` goes through rows in parts and picks, of each key,
    one of the rows it sees; rows picked for one left side serve the others too.
    """

    def __init__(self, wanted: np.ndarray, lists: list[int]):
        self.lists = sorted(set(lists), key=lambda x: -x.bit_count())
        self.values = [np.unique(c) for c in wanted.T]
        self.known: dict[int, np.ndarray] = {}
        self.of_wanted: dict[int, np.ndarray] = {}
        at = [np.searchsorted(v, c) for v, c in zip(self.values, wanted.T, strict=True)]
        for lhs in self.lists:
            self._number(lhs, at, len(wanted))
        self.met = {lhs: np.zeros(int(self.of_wanted[lhs].max(initial=-1)) + 1, bool) for lhs in self.lists}

    def _number(self, lhs: int, at: list[np.ndarray], n: int) -> np.ndarray:
        if lhs not in self.of_wanted:
            if not lhs:
                self.of_wanted[lhs] = np.zeros(n, "i8")
            else:
                last = lhs.bit_length() - 1
                both = self._number(lhs & ~(1 << last), at, n) * len(self.values[last]) + at[last]
                self.known[lhs], self.of_wanted[lhs] = np.unique(both, return_inverse=True)
        return self.of_wanted[lhs]

    @staticmethod
    def _places(known: np.ndarray, asked: np.ndarray) -> np.ndarray:
        """Where the asked values stand among the known ones, -1 for others."""
        if not len(known):
            return np.full(len(asked), -1)
        at = np.minimum(np.searchsorted(known, asked), len(known) - 1)
        return np.where(known[at] == asked, at, -1)

    def _find(self, lhs: int, at: list[np.ndarray], n: int, done: dict) -> tuple[np.ndarray, np.ndarray]:
        """The rows whose key some wanted row has, and the numbers of these keys."""
        if lhs not in done:
            if not lhs:
                done[lhs] = np.arange(n), np.zeros(n, "i8")
            else:
                last = lhs.bit_length() - 1
                rows, keys = self._find(lhs & ~(1 << last), at, n, done)
                keys = self._places(self.known[lhs], np.where(at[last][rows] < 0, -1, keys * len(self.values[last]) + at[last][rows]))
                done[lhs] = rows[keys >= 0], keys[keys >= 0]
        return done[lhs]

    def pick(self, codes: np.ndarray) -> np.ndarray:
        """Marks rows of which each is the first seen with some wanted key; the keys that any row has are met from then on."""
        n, done = len(codes), {}
        out = np.zeros(n, bool)
        at = [self._places(v, c) for v, c in zip(self.values, codes.T, strict=True)]
        for lhs in self.lists:
            rows, keys = self._find(lhs, at, n, done)
            met = self.met[lhs]
            met[keys[out[rows]]] = True
            rows, keys = rows[~met[keys]], keys[~met[keys]]
            first = np.unique(keys, return_index=True)[1]
            out[rows[first]] = True
            met[keys] = True
        return out

    def there(self) -> dict[int, np.ndarray]:
        """Of each left side, whether each wanted row's key was met."""
        return {lhs: self.met[lhs][self.of_wanted[lhs]] for lhs in self.lists}


def _picked(m: int, wanted: np.ndarray, lists: list[int], names: list[str], gone: list[str]):
    """The rows that ``KeysAhead`` picks in each partition, and all rows with one of these names; rows that go are not picked for others."""

    def run(batches):
        keys, named, going = KeysAhead(wanted, lists), pa.array(names, pa.string()), pa.array(gone, pa.string())
        for b in batches:
            codes = np.stack([b[f"c{i}"].to_numpy() for i in range(m)], axis=1)
            stays = ~pc.is_in(b["_key"], value_set=going).to_numpy(zero_copy_only=False)
            out = pc.is_in(b["_key"], value_set=named).to_numpy(zero_copy_only=False) | ~stays
            out[np.flatnonzero(stays)[keys.pick(codes[stays])]] = True
            if out.any():
                yield b.filter(pa.array(out))

    return run


def rows_ahead(rows: DataFrame, m: int, wanted: np.ndarray, lists: list[int], names: list[str], gone: list[str]) -> pa.Table:
    """Rows (rid, _key, c0, ..., k0, ...) that rows to come will meet, in one pass without a shuffle: a few of each key of a left side, and all with these names."""
    return rows.mapInArrow(_picked(m, wanted, lists, names, gone), rows.schema).toArrow()


def agree_mask(m: int, a: str = "a", b: str = "b") -> Column:
    """The columns in which two encoded rows agree, as words of 62 bits."""
    words = []
    for low in range(0, m, 62):
        word = F.lit(0).cast("long")
        for i in range(low, min(m, low + 62)):
            word = word + F.shiftleft((F.col(f"{a}.c{i}").eqNullSafe(F.col(f"{b}.c{i}"))).cast("long"), i - low)
        words.append(word)
    return F.array(*words)


def join_mask(words: list[int]) -> int:
    return sum(w << 62 * k for k, w in enumerate(words))


def neighbour_pairs(encoded: DataFrame, attr: int, m: int, window: int | list[int], first_new: int | None = None, salt_rows: int = 1 << 20) -> DataFrame:
    """(mask, rid_a, rid_b) of rows ``window`` apart in the sorted order of each cluster of a column, for each of several windows after one sort; with first_new only pairs that hold a new row.

    A very large cluster is sorted in parts, so no task gets more than about ``salt_rows`` rows of it on average.
    """
    from pyspark.sql import Window as W

    rows = encoded if first_new is None else restrict_to_pivot(encoded, attr, first_new)
    order = [f"c{(attr + k) % m}" for k in range(1, m)] + ["rid"]
    part = F.floor(F.col("rid") / F.lit(salt_rows))
    w = W.partitionBy(f"c{attr}", part).orderBy(*order)
    me = F.struct("rid", *(f"c{i}" for i in range(m)))
    before = F.array(*(F.lag(me, d).over(w) for d in ([window] if isinstance(window, int) else window)))
    pairs = rows.select(me.alias("b"), before.alias("before")).select("b", F.explode("before").alias("a")).where("a is not null")
    if first_new is not None:
        pairs = pairs.where((F.col("a.rid") >= first_new) | (F.col("b.rid") >= first_new))
    return pairs.select(agree_mask(m).alias("mask"), F.col("a.rid").alias("rid_a"), F.col("b.rid").alias("rid_b"))


#: Rows whose pairs the quadratic comparisons take at most.
PAIR_ROWS = 20_000


def partner_pairs(encoded: DataFrame, m: int, first_new: int) -> DataFrame:
    """(mask, rid_a, rid_b): every new row with every row that shares a value with it. Quadratic in the clusters; for small batches."""
    new = encoded.where(F.col("rid") >= first_new)
    _few(new)
    out = None
    for i in range(m):
        pairs = new.alias("a").join(encoded.alias("b"), F.col(f"a.c{i}") == F.col(f"b.c{i}")).where(F.col("a.rid") != F.col("b.rid"))
        pairs = pairs.select(agree_mask(m).alias("mask"), F.col("a.rid").alias("rid_a"), F.col("b.rid").alias("rid_b"))
        out = pairs if out is None else out.unionByName(pairs)
    return out


def _few(rows: DataFrame) -> None:
    if rows.limit(PAIR_ROWS + 1).count() > PAIR_ROWS:
        raise ValueError(f"pairs are compared of {PAIR_ROWS} rows at most")


def check_one(encoded: DataFrame, lhs: int, rhs: int) -> Witness | None:
    """A violating pair of one candidate, or None; the first group that breaks it ends the job."""
    v, by = F.col(f"c{rhs}"), [F.col(f"c{i}") for i in bits(lhs)]
    groups = encoded.groupBy(*(c.alias(f"_k{i}") for i, c in enumerate(by))).agg(F.min(v).alias("lo"), F.max(v).alias("hi"), F.min_by("rid", v).alias("a"), F.max_by("rid", v).alias("b"))
    row = groups.where("lo < hi").limit(1).collect()
    return (row[0].a, row[0].b) if row else None


def look_up(encoded: DataFrame, rids: DataFrame, lookup_method: str = "hash") -> DataFrame:
    """Rows by id: "hash" joins with a hash table of the ids, "sorted" merges both sides in order of id."""
    if lookup_method not in ("hash", "sorted"):
        raise ValueError(f"no such look-up: {lookup_method}")
    return encoded.join(rids.select("rid").hint("shuffle_hash" if lookup_method == "hash" else "merge"), "rid", "left_semi")


def agree_sets(pairs: DataFrame) -> DataFrame:
    """(mask, rid_a, rid_b, pairs): the different agree sets with one pair each."""
    return pairs.groupBy("mask").agg(F.min(F.struct("rid_a", "rid_b")).alias("p"), F.count("*").alias("pairs")).select("mask", "p.rid_a", "p.rid_b", "pairs")


#: Columns up to which the agree sets of all pairs are counted by sets of columns, of which there are 2 ** m.
COUNTED_COLUMNS = 12


def counted_agree_sets(encoded: DataFrame, m: int) -> dict[int, int]:
    """Agree set -> number of pairs, over all pairs of rows, without a pair being made.

    The groups of a set of columns say how many pairs agree at least there; what
    agrees on more is taken off, from large sets to small ones. Costs follow the
    rows, whatever the sizes of their clusters; the columns must be few.
    """
    if m > COUNTED_COLUMNS:
        raise ValueError(f"agree sets are counted over {COUNTED_COLUMNS} columns at most")
    cols = [f"c{i}" for i in range(m)]
    groups = encoded.select(*cols).cube(*cols).agg(F.grouping_id().alias("g"), F.count("*").cast("decimal(18,0)").alias("n"))
    doubled = groups.groupBy("g").agg(F.sum(F.col("n") * (F.col("n") - 1).cast("decimal(18,0)")).alias("pairs"))  # each pair twice
    at_least = {(1 << m) - 1 & ~int(f"{r.g:0{m}b}"[::-1], 2): int(r.pairs) // 2 for r in doubled.collect()}  # 2**m rows
    for i in range(m):  # leaves out, column by column, the pairs that agree there too
        for x in at_least:
            if not x >> i & 1:
                at_least[x] -= at_least[x | 1 << i]
    return {x: n for x, n in at_least.items() if n}


def all_pair_agree_sets(encoded: DataFrame, m: int) -> DataFrame:
    """Of all pairs of rows, by a nested-loop join: the quadratic baseline, for tiny tables only."""
    _few(encoded)
    pairs = encoded.alias("a").join(encoded.alias("b"), F.col("a.rid") < F.col("b.rid"))
    return agree_sets(pairs.select(agree_mask(m).alias("mask"), F.col("a.rid").alias("rid_a"), F.col("b.rid").alias("rid_b")))


def violating_groups(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """(lhs columns, values, rows): the groups that break lhs -> rhs, for repair."""
    return df.groupBy(*lhs).agg(F.count_distinct(F.struct(rhs)).alias("n_values"), F.count("*").alias("n_rows")).where("n_values > 1")


def fd_error(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """(rows, to_drop): the least number of rows to drop so that lhs -> rhs holds."""
    sizes = df.groupBy(*lhs, rhs).agg(F.count("*").alias("n"))
    groups = sizes.groupBy(*lhs).agg(F.sum("n").alias("all"), F.max("n").alias("most"))
    return groups.agg(F.coalesce(F.sum("all"), F.lit(0)).alias("n_rows"), F.coalesce(F.sum(F.col("all") - F.col("most")), F.lit(0)).alias("to_drop"))


def lattice_report(df: DataFrame, columns: list[str]) -> DataFrame:
    """(lhs, rhs, status) of every annotation of a small lattice: "trivial", "valid", "minimal", "invalid" or "maximal non-dependency", from one CUBE."""
    m = len(columns)
    flag = F.grouping_id()
    sizes = df.cube(*columns).agg(flag.alias("g")).groupBy("g").agg(F.count("*").alias("n"))
    n = {(1 << m) - 1 & ~int(f"{r.g:0{m}b}"[::-1], 2): r.n for r in sizes.collect()}  # 2**m rows
    valid = {(x, r) for x in n for r in range(m) if n[x] == n[x | 1 << r]}
    rows = []
    for x in n:
        for r in range(m):
            if x >> r & 1:
                status = "trivial"
            elif (x, r) in valid:
                status = "valid" if any((x ^ 1 << i, r) in valid for i in bits(x)) else "minimal"
            else:
                wider = [(x | 1 << i, r) for i in range(m) if i != r and not x >> i & 1]
                status = "maximal non-dependency" if all(w in valid for w in wider) else "invalid"
            rows.append((",".join(c for i, c in enumerate(columns) if x >> i & 1), columns[r], status))
    return df.sparkSession.createDataFrame(rows, "lhs string, rhs string, status string")


def surviving(encoded: DataFrame, dead: DataFrame) -> DataFrame:
    """Rows whose id is not among the dead."""
    return encoded.join(dead.select("rid"), "rid", "left_anti")


def stale_witnesses(witnesses: DataFrame, dead: DataFrame) -> DataFrame:
    """Pairs of proof (..., rid_a, rid_b) of which a row is dead; their non-dependencies have to be validated again."""
    a = witnesses.join(dead.select(F.col("rid").alias("rid_a")), "rid_a", "left_semi")
    b = witnesses.join(dead.select(F.col("rid").alias("rid_b")), "rid_b", "left_semi")
    return a.select(*witnesses.columns).unionByName(b.select(*witnesses.columns)).distinct()


def violating_pairs(df: DataFrame, lhs: list[str], rhs: str, key: str) -> DataFrame:
    """(lhs, key_a, key_b): two rows of each group that breaks lhs -> rhs, from the least key of each of its values."""
    firsts = df.groupBy(*lhs, rhs).agg(F.min(key).alias("_key"))
    return firsts.groupBy(*lhs).agg(F.min("_key").alias("key_a"), F.max("_key").alias("key_b")).where("key_a < key_b")


def top_violations(df: DataFrame, lhs: list[str], rhs: str, k: int) -> DataFrame:
    """The k groups with the most values, then rows, that break lhs -> rhs."""
    return violating_groups(df, lhs, rhs).orderBy(F.desc("n_values"), F.desc("n_rows"), *lhs).limit(k)


def group_histograms(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """(lhs, histogram): how often each right-hand value occurs in each group, as a map; for right sides of few values."""
    sizes = df.groupBy(*lhs, rhs).agg(F.count("*").alias("n")).where(F.col(rhs).isNotNull())
    return sizes.groupBy(*lhs).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct(rhs, "n")))).alias("histogram"))


def neighbour_agreement(df: DataFrame, cluster: str, order: str, other: str, window: int) -> DataFrame:
    """(cluster, n_pairs, n_agree): pairs at most ``window`` apart in a cluster's order, and how many agree in another column, null-safely; one sort."""
    from pyspark.sql import Window as W

    w = W.partitionBy(cluster).orderBy(order)
    there = F.array(*(F.lag(F.struct(F.col(other).alias("v")), d).over(w) for d in range(1, window + 1)))
    pairs = df.select(cluster, F.col(other).alias("_v"), F.filter(there, lambda x: x.isNotNull()).alias("_there"))
    same = F.aggregate("_there", F.lit(0).cast("long"), lambda n, x: n + x["v"].eqNullSafe(F.col("_v")).cast("long"))
    return pairs.groupBy(cluster).agg(F.sum(F.size("_there")).cast("long").alias("n_pairs"), F.sum(same).alias("n_agree")).where("n_pairs > 0")


def neighbour_agreement_join(df: DataFrame, cluster: str, order: str, other: str, window: int) -> DataFrame:
    """The same by a join on ranges of ranks."""
    from pyspark.sql import Window as W

    ranked = df.select(F.col(cluster), F.col(other), F.row_number().over(W.partitionBy(cluster).orderBy(order)).alias("rn"))
    b = ranked.select(F.col(cluster).alias("_c"), F.col(other).alias("_o"), F.col("rn").alias("_rn"))
    pairs = ranked.join(b, F.col(cluster).eqNullSafe(F.col("_c")) & F.col("_rn").between(F.col("rn") + 1, F.col("rn") + window))
    return pairs.groupBy(cluster).agg(F.count("*").alias("n_pairs"), F.sum(F.col(other).eqNullSafe(F.col("_o")).cast("long")).alias("n_agree"))


def group_numbers(df: DataFrame, columns: list[str], sets: list[list[str]]) -> DataFrame:
    """(lhs, n_groups) of the listed sets of columns, in one pass by GROUPING SETS."""
    grouped = df.groupingSets([[F.col(c) for c in s] for s in sets], *columns).agg(F.grouping_id().alias("g"))
    used = [F.when(F.col("g").bitwiseAND(F.lit(1 << len(columns) - 1 - i)) == 0, F.lit(c)) for i, c in enumerate(columns)]
    return grouped.groupBy("g").agg(F.count("*").alias("n_groups")).select(F.concat_ws(",", *used).alias("lhs"), "n_groups")
