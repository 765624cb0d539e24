"""Keeps the minimal dependencies of a changing relation: batch by batch, exact after each.

A batch's deletes can only make dependencies valid, its inserts can only break
them. Deletes therefore walk the maximal non-dependencies from large left sides
to small ones, inserts the minimal dependencies from small to large, and either
walk moves what changed between the covers (see ``covers.Covers``).
"""

from __future__ import annotations

import random
import time
from collections import Counter, deque
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field, replace

from .covers import Covers, CoverTree, Fd, bits, positive_from_agree_sets
from .relation import RelationSpec


@dataclass(frozen=True)
class Options:
    """cluster_pruning: only groups with new rows are validated. search: how pairs are searched when many validations fail
    ("progressive", "neighbours" under one sort, "all_partners" that share a value with a new row, "off").
    prune: which rows a validation reads, those of the pivot's touched clusters ("pivot") or those whose whole key a new row has ("key").
    policy: a batch that deletes a key no row has, or twice, or inserts one that a row has, or a null key, is refused as a whole
    ("strict"), or these changes are left out and counted ("lenient").
    validation_pruning: non-dependencies with a living pair of proof are skipped. depth_first: valid seeds are followed down. The ratios say when to switch.
    widen: a failed validation's pair also proves its whole agree set."""

    cluster_pruning: bool = True
    search: str = "progressive"
    validation_pruning: bool = True
    depth_first: bool = True
    order: str = "deletes_first"
    delete_view: str = "post_batch"
    switch_ratio: float = 0.10
    search_stop_ratio: float = 0.10
    dfs_ratio: float = 0.10
    dfs_sample: float = 0.10
    max_window: int = 64
    prune: str = "key"
    widen: bool = True
    seed: int = 1
    keys: tuple[int, ...] = ()
    policy: str = "strict"

    def __post_init__(self):
        for name, known in (("search", ("progressive", "neighbours", "all_partners", "off")), ("order", ("deletes_first", "inserts_first")), ("delete_view", ("post_batch", "survivors")), ("prune", ("key", "pivot", "none")), ("policy", ("strict", "lenient"))):
            if getattr(self, name) not in known:
                raise ValueError(f"{name} must be one of {known}")

    @classmethod
    def basic(cls) -> Options:
        """None of the four strategies; neighbours under one sort are compared instead of a growing window."""
        return cls(cluster_pruning=False, search="neighbours", validation_pruning=False, depth_first=False, widen=False)


def ablation_grid() -> dict[str, Options]:
    """The eight combinations of strategies that the experiments compare."""
    none = Options.basic()
    full = replace(none, cluster_pruning=True, search="progressive", validation_pruning=True, depth_first=True)
    return {
        "none": none,
        "violation search": replace(none, search="progressive"),
        "depth-first": replace(none, depth_first=True),
        "cluster pruning": replace(none, cluster_pruning=True),
        "validation pruning": replace(none, validation_pruning=True),
        "search+depth": replace(none, search="progressive", depth_first=True),
        "search+depth+cluster": replace(none, search="progressive", depth_first=True, cluster_pruning=True),
        "all": full,
    }


@dataclass
class BatchResult:
    batch_id: int
    n_changes: int
    ms: float
    appeared: set[Fd]
    vanished: set[Fd]
    counters: dict[str, int] = field(default_factory=dict)
    #: (phase, columns on the left, candidates, those that failed (inserts) or became valid (deletes)) of each level that was validated.
    levels: list[tuple[str, int, int, int]] = field(default_factory=list)
    #: (window, pairs compared, pairs that broke a dependency) of each round of the violation search.
    rounds: list[tuple[int, int, int]] = field(default_factory=list)
    #: Changes left out under the lenient policy, by reason.
    ignored: dict[str, int] = field(default_factory=dict)


class ChangesRejected(ValueError):
    """A batch that the strict policy refuses; nothing was changed. ``counts`` says how many changes of which kind."""

    def __init__(self, counts: dict[str, int]):
        super().__init__(f"batch refused: {counts}")
        self.counts = counts


#: Results of the last batches that are kept for repeated deliveries.
KEPT_RESULTS = 64
#: Batches whose results the log keeps in memory for reports.
KEPT_LOG = 100_000


class Maintainer:
    def __init__(self, spec: RelationSpec, engine, positive: Iterable[Fd], options: Options | None = None, negative: Iterable[Fd] | None = None):
        self.spec, self.engine, self.options = spec, engine, options or Options()
        self.covers = Covers(spec.m, positive, negative)
        self.initial = set(self.covers.pos)
        self.log: deque[BatchResult] = deque(maxlen=KEPT_LOG)
        self.batch_id = 0
        self._random = random.Random(self.options.seed)
        self._done: dict[int, BatchResult] = {}
        self._last_id: int | None = None
        self._skipped = 0
        self._touched = (1 << spec.m) - 1
        self._levels: list[tuple[str, int, int, int]] = []
        self._rounds: list[tuple[int, int, int]] = []

    def _affected(self, level: dict[int, int]) -> dict[int, int]:
        """The candidates with a column that the batch touched."""
        out = {lhs: rhs if lhs & self._touched else rhs & self._touched for lhs, rhs in level.items()}
        return {lhs: rhs for lhs, rhs in out.items() if rhs}

    # A batch --------------------------------------------------------------

    def applied(self, batch_id: int | None) -> BatchResult | None:
        """What a batch returned that was applied before. Ids grow, so one up to the last was applied; of old ones only that is known."""
        if batch_id is None or self._last_id is None or batch_id > self._last_id:
            return None
        return self._done.get(batch_id) or BatchResult(batch_id, 0, 0.0, set(), set())

    def _admit(self, rows: list, keys: list | None, delete_keys: list) -> tuple[list, list | None, list[int], dict[str, int]]:
        """Looks all keys up before anything changes: (rows, their keys, ids to delete, what is left out by reason)."""
        named = self.engine.keys_of(rows) if keys is None else keys
        there = self.engine.locate({k for k in [*delete_keys, *(named or ())] if k is not None})
        bad: Counter[str] = Counter()
        gone: dict = {}
        for k in delete_keys:
            if k is None:
                bad["null_keys"] += 1
            elif k not in there or k in gone:
                bad["unknown_keys"] += 1
            else:
                gone[k] = there[k]
        if named is not None:
            kept, new = [], set()
            for row, k in zip(rows, named, strict=True):
                if k is None:
                    bad["null_keys"] += 1
                elif k in new or k in there and k not in gone:
                    bad["repeated_keys"] += 1
                else:
                    new.add(k)
                    kept.append((row, k))
            rows, named = [r for r, _ in kept], [k for _, k in kept]
        if bad and self.options.policy == "strict":
            raise ChangesRejected(dict(bad))
        return rows, named, list(gone.values()), dict(bad)

    def apply_batch(self, inserts: Iterable[tuple], delete_keys: Iterable, batch_id: int | None = None, keys: Iterable | None = None, touched: int | None = None) -> BatchResult:
        """Takes a batch's net inserts and deletes; a batch id (they grow) that was applied before returns what it returned then.

        keys: what later deletes name the inserted rows by, else the key column's values.
        touched: the columns whose values changed, if the batch has updates only (``sources.changes.touched_columns``):
        a dependency with none of them keeps the values it had, row by row, so it is not looked at.
        """
        if (before := self.applied(batch_id)) is not None:
            return before
        began = time.perf_counter()
        inserts, delete_keys, keys = list(inserts), list(delete_keys), None if keys is None else list(keys)
        inserts, keys, dead, ignored = self._admit(inserts, keys, delete_keys)
        o = self.options
        counted = self._start(touched if touched is not None and o.order == "deletes_first" and o.delete_view == "post_batch" else None)
        first_new = None
        if o.order == "inserts_first":
            if inserts:
                first_new = self.engine.insert(inserts, keys)
                self._inserts(first_new)
            if dead:
                self.engine.drop(dead)
                self._deletes(set(dead), first_new)
        else:
            if dead:
                self.engine.drop(dead)
            if inserts and o.delete_view == "post_batch":
                first_new = self.engine.insert(inserts, keys)
            if dead:
                self._deletes(set(dead))
            if inserts and first_new is None:
                first_new = self.engine.insert(inserts, keys)
            if inserts:
                self._inserts(first_new)
        return self._finish(batch_id, len(inserts) + len(dead), began, counted, ignored)

    def apply_tables(self, inserts, delete_keys, batch_id: int | None = None) -> BatchResult:
        """The same for a batch of any size, as DataFrames for a ``SparkEngine``: rows (with ``_key``, or the spec's key column) and keys to delete.

        Rows and ids of the batch stay in tables. Every pair of proof is checked by
        one look-up of its rows among the dead. Keys are taken as they come: ones
        that no row has delete nothing, so the caller nets changes first
        (``sources.changes.collapse``).
        """
        if (before := self.applied(batch_id)) is not None:
            return before
        began, counted, n = time.perf_counter(), self._start(None), 0
        first_new = None
        if delete_keys is not None:
            n += self.engine.delete_table(delete_keys)
        if inserts is not None:
            start = self.engine.n
            first_new = self.engine.insert_table(inserts)
            n += self.engine.runs[-1]["rows"] if self.engine.n > start else 0
        if delete_keys is not None:
            held = {rid for pair in self.covers.witness.values() for rid in pair}  # a pair a non-dependency
            self._deletes(self.engine.dead_among(held))
        if inserts is not None:
            self._inserts(first_new)
        return self._finish(batch_id, n, began, counted, {})

    def _start(self, touched: int | None) -> dict[str, int]:
        self._touched = (1 << self.spec.m) - 1 if touched is None else touched
        self._levels, self._rounds = [], []
        self.covers.pos.mark()
        self.covers.neg.mark()
        self.covers.changed_witness = set()
        return dict(self.engine.counters) | {"flips": self.covers.flips, "skipped": self._skipped}

    def _finish(self, batch_id: int | None, n: int, began: float, counted: dict[str, int], ignored: dict[str, int]) -> BatchResult:
        self.engine.end_batch()
        self.batch_id += 1
        came, went = self.covers.pos.came(), self.covers.pos.went()
        name = self.batch_id if batch_id is None else batch_id
        if batch_id is not None:
            self._last_id = batch_id
        self.engine.commit(self._record, self._base)
        now = dict(self.engine.counters) | {"flips": self.covers.flips, "skipped": self._skipped}
        out = BatchResult(name, n, 1e3 * (time.perf_counter() - began), came, went, {k: now[k] - counted[k] for k in now}, self._levels, self._rounds, ignored)
        self.log.append(out)
        if batch_id is not None:
            self._done[batch_id] = out
            while len(self._done) > KEPT_RESULTS:
                del self._done[next(iter(self._done))]
        return out

    # What lasts -----------------------------------------------------------

    def _record(self) -> dict:
        """What this batch changed in the covers."""
        c = self.covers
        return {
            "batch": self.batch_id, "last_id": self._last_id, "came": sorted(c.pos.came()), "went": sorted(c.pos.went()),
            "neg_came": sorted(c.neg.came()), "neg_went": sorted(c.neg.went()), "proofs": [[*fd, *(c.witness.get(fd) or ())] for fd in sorted(c.changed_witness)],
        }

    def _base(self) -> dict:
        c = self.covers
        return {"batch": self.batch_id, "last_id": self._last_id, "pos": sorted(c.pos), "neg": sorted(c.neg), "proofs": [[*fd, *pair] for fd, pair in sorted(c.witness.items())]}

    @classmethod
    def reopen(cls, spec: RelationSpec, engine, base: dict, records: list[dict], options: Options | None = None) -> Maintainer:
        """The maintainer as of its last whole batch, from what ``SparkEngine.reopen`` gives; an unfinished batch counts as not applied."""
        pos, neg = {tuple(x) for x in base["pos"]}, {tuple(x) for x in base["neg"]}
        proofs = {(x[0], x[1]): (x[2], x[3]) for x in base["proofs"]}
        for r in records:
            pos = (pos - {tuple(x) for x in r["went"]}) | {tuple(x) for x in r["came"]}
            neg = (neg - {tuple(x) for x in r["neg_went"]}) | {tuple(x) for x in r["neg_came"]}
            for lhs, rhs, *pair in r["proofs"]:
                proofs.pop((lhs, rhs), None)
                if pair:
                    proofs[lhs, rhs] = tuple(pair)
        out = cls(spec, engine, pos, options, neg)
        for fd, pair in proofs.items():
            if fd in out.covers.neg:
                out.covers.prove(fd, pair)
        last = records[-1] if records else base
        out.batch_id, out._last_id = last["batch"], last["last_id"]
        return out

    # Tables ---------------------------------------------------------------

    def tables(self, spark) -> dict:
        """positive_cover, negative_cover (with a pair of proof where one is known) and fd_changes, as DataFrames of the state now."""
        from .metrics import fd_changes
        from .relation import fds_frame

        spec = self.spec
        rows = [(",".join(spec.names(lhs)), spec.columns[rhs], lhs.bit_count(), *self.covers.witness.get((lhs, rhs), (None, None))) for lhs, rhs in self.covers.neg]
        neg = spark.createDataFrame(rows, "lhs string, rhs string, arity int, rid_a long, rid_b long")
        return {"positive_cover": fds_frame(spark, spec, self.covers.pos), "negative_cover": neg, "fd_changes": fd_changes(spark, self)}

    def register_views(self, spark) -> None:
        """The same as temporary views for SQL."""
        for name, df in self.tables(spark).items():
            df.createOrReplaceTempView(name)

    def save(self, spark, path: str) -> None:
        """Writes the minimal dependencies and, last, the number of the batch they belong to; a maintainer can be started from them (``load_fds``)."""
        from .relation import fds_arrays

        fds_arrays(spark, self.spec, self.covers.pos).write.mode("overwrite").parquet(f"{path}/positive_cover/batch={self.batch_id}")
        spark.createDataFrame([(self.batch_id,)], "batch_id long").write.mode("overwrite").parquet(f"{path}/committed")

    # Inserts --------------------------------------------------------------

    def _inserts(self, first_new: int) -> None:
        o, covers = self.options, self.covers
        unchecked = lambda lhs: not any(k & lhs == k for k in o.keys)
        for size in range(self.spec.m):
            level = self._affected({lhs: rhs for lhs, rhs in covers.pos.level(size).items() if unchecked(lhs)})
            if not level:
                continue
            asked = sum(x.bit_count() for x in level.values())
            broken = self.engine.check(level, first_new if o.cluster_pruning else None, o.prune)
            self._levels.append(("inserts", size, asked, len(broken)))
            self._prove(broken)
            if len(broken) > o.switch_ratio * asked:
                self._search(first_new)

    def _prove(self, broken: dict[Fd, tuple[int, int]]) -> None:
        if not self.options.widen:
            for (lhs, rhs), pair in broken.items():
                self.covers.fails(lhs, rhs, pair)
            return
        pairs = list(dict.fromkeys(broken.values()))
        mask = dict(zip(pairs, self.engine.agree(pairs), strict=True))
        for (_, rhs), pair in broken.items():
            self.covers.fails(mask[pair], rhs, pair)

    def _learn(self, found: dict[int, tuple[int, int]]) -> int:
        everything = (1 << self.spec.m) - 1
        return sum(any([self.covers.fails(mask, rhs, pair) for rhs in bits(everything & ~mask)]) for mask, pair in found.items())

    def _search(self, first_new: int | None) -> None:
        """Looks for more violations among neighbours, further apart from round to round while that pays."""
        o = self.options
        if o.search == "off":
            return
        seen: set[int] = set()
        window = 1
        while window <= o.max_window:
            if o.search == "all_partners":
                if first_new is None:
                    return
                found, compared = self.engine.partners(first_new)
            else:
                found, compared = self.engine.search(window, first_new, one_sort=o.search == "neighbours")
            fresh = {m: p for m, p in found.items() if m not in seen}
            seen |= fresh.keys()
            useful = self._learn(fresh)
            self._rounds.append((window, compared, useful))
            if o.search != "progressive" or not compared or useful < o.search_stop_ratio * compared:
                return
            window += 1

    # Deletes --------------------------------------------------------------

    def _restore(self, first_new: int) -> None:
        """Dependencies that held before the batch and that its inserts broke hold again if no new row breaks them now: only groups with one are validated."""
        cands: dict[int, int] = {}
        for lhs, rhs in self.covers.pos.went():
            cands[lhs] = cands.get(lhs, 0) | 1 << rhs
        if not cands:
            return
        failing = self.engine.check(cands, first_new if self.options.cluster_pruning else None, self.options.prune)
        for lhs in sorted(cands, key=int.bit_count):
            for rhs in bits(cands[lhs]):
                if (lhs, rhs) not in failing:
                    self.covers.holds(lhs, rhs)

    def _deletes(self, dead: set[int], first_new: int | None = None) -> None:
        """first_new: the batch's rows from there on came before the deletes."""
        o, covers = self.options, self.covers
        covers.expire(dead)
        if first_new is not None:
            self._restore(first_new)
        for size in range(self.spec.m - 1, -1, -1):
            level = self._affected(covers.unproved(size) if o.validation_pruning else covers.neg.level(size))
            asked = sum(x.bit_count() for x in level.values())
            if o.validation_pruning:
                self._skipped += covers.neg.sizes[size] - asked
            if not level:
                continue
            still = self.engine.check(level)
            resolved = [(lhs, r) for lhs, rhs in sorted(level.items()) for r in bits(rhs) if (lhs, r) not in still]
            self._levels.append(("deletes", size, asked, len(resolved)))
            for fd, pair in still.items():
                if fd in covers.neg:
                    covers.prove(fd, pair)
            if o.depth_first and len(resolved) > o.dfs_ratio * asked:  # first, so that what it finds spares the levels between
                some = self._random.sample(resolved, max(1, int(o.dfs_sample * len(resolved))))
                self._dive(some)
            for lhs, rhs in resolved:
                covers.holds(lhs, rhs)

    def _dive(self, seeds: list[Fd]) -> None:
        """Follows valid seeds down to a smallest valid left side each and records those first.

        A left side loses one column after the other, those of all seeds in one
        validation, and keeps a loss that leaves it valid: as many steps as columns,
        where all paths down would be exponentially many. What other paths lead to
        the walk over the levels finds.
        """
        now = {seed: seed[0] for seed in seeds}
        for i in range(self.spec.m):
            steps = {(seed, (lhs ^ 1 << i, seed[1])) for seed, lhs in now.items() if lhs >> i & 1}
            known = {fd for _, fd in steps if self.covers.pos.has_subset(*fd)}
            cands: dict[int, int] = {}
            for lhs, rhs in {fd for _, fd in steps} - known:
                cands[lhs] = cands.get(lhs, 0) | 1 << rhs
            failing = self.engine.check(cands) if cands else {}
            now |= {seed: fd[0] for seed, fd in steps if fd not in failing}
        for lhs, rhs in sorted({(lhs, seed[1]) for seed, lhs in now.items() if lhs != seed[0]}, key=lambda fd: fd[0].bit_count()):
            self.covers.holds(lhs, rhs)


# Static discovery ------------------------------------------------------------


def _validate_up(covers: Covers, engine, on_failure: Callable[[int, int], None] | None = None) -> None:
    for size in range(covers.m):
        level = covers.pos.level(size)
        if not level:
            continue
        broken = engine.check(level)
        pairs = list(dict.fromkeys(broken.values()))
        mask = dict(zip(pairs, engine.agree(pairs), strict=True))
        for (_, rhs), pair in broken.items():
            covers.fails(mask[pair], rhs, pair)
        if on_failure:
            on_failure(len(broken), sum(x.bit_count() for x in level.values()))


def _nothing_known(m: int) -> Covers:
    return Covers(m, [(0, rhs) for rhs in range(m)])


def discover_hybrid(spec: RelationSpec, engine, switch_ratio: float = 0.10, max_window: int = 16) -> Covers:
    """All minimal dependencies: sampled neighbours first, level-wise validation after, and sampling again when many fail."""
    covers = _nothing_known(spec.m)
    state = {"window": 0}

    def sample() -> None:
        everything = (1 << spec.m) - 1
        while state["window"] < max_window:
            state["window"] += 1
            found, compared = engine.search(state["window"])
            useful = sum(any([covers.fails(mask, rhs, pair) for rhs in bits(everything & ~mask)]) for mask, pair in found.items())
            if useful < switch_ratio * max(1, len(found)):
                return

    sample()
    _validate_up(covers, engine, lambda failed, asked: sample() if failed > switch_ratio * asked else None)
    return covers


def discover_levelwise(spec: RelationSpec, engine) -> Covers:
    """All minimal dependencies by validation alone, level by level."""
    covers = _nothing_known(spec.m)
    for size in range(spec.m):
        if level := covers.pos.level(size):
            for (lhs, rhs), pair in engine.check(level).items():
                covers.fails(lhs, rhs, pair)
    return covers


def discover_induction(spec: RelationSpec, agree_sets: Iterable[int]) -> CoverTree:
    """All minimal dependencies from all agree sets of pairs of rows; the empty set is one of them unless every pair shares a value."""
    return positive_from_agree_sets(spec.m, agree_sets)


def load_fds(spark, path: str, spec: RelationSpec) -> set[Fd]:
    """The minimal dependencies of the last batch that was saved as a whole."""
    batch = spark.read.parquet(f"{path}/committed").first()[0]
    rows = spark.read.parquet(f"{path}/positive_cover/batch={batch}").collect()
    return {(spec.mask(*r.lhs), spec.columns.index(r.rhs)) for r in rows}


def reopen(spark, spec: RelationSpec, schema, path: str, options: Options | None = None, **engine) -> Maintainer:
    """A maintainer from its folder, as of the last batch whose entry was written."""
    from .spark_engine import SparkEngine

    return Maintainer.reopen(spec, *SparkEngine.reopen(spark, spec, schema, path, **engine), options)


def bootstrap(spec: RelationSpec, engine, options: Options | None = None, fds: Iterable[Fd] | None = None) -> Maintainer:
    """A maintainer from given minimal dependencies, or from a static discovery, whose pairs of proof it takes over."""
    if fds is not None:
        out = Maintainer(spec, engine, fds, options)
        engine.commit(out._record, out._base)
        return out
    found = discover_hybrid(spec, engine)
    out = Maintainer(spec, engine, found.pos, options)
    for fd, pair in found.witness.items():
        if fd in out.covers.neg:
            out.covers.prove(fd, pair)
    engine.commit(out._record, out._base)
    return out
