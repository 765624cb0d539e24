import random
from types import SimpleNamespace

import numpy as np
import pytest
from depkeeper import engines, experiments, metrics
from depkeeper.covers import bits
from depkeeper.engines import LocalEngine
from depkeeper.maintain import Options, ablation_grid, bootstrap, discover_hybrid, load_fds
from depkeeper.operators import validate
from depkeeper.relation import RelationSpec
from depkeeper.sources.changes import DonorHistory, change_schema
from depkeeper.spark_engine import SparkEngine
from depkeeper.streaming import run as streaming
from depkeeper.workloads import Workload, events
from test_maintain import FINAL, NEW, PEOPLE, SPEC, brute
from test_streaming import ROW


def test_exactness_is_asserted():
    keeper = bootstrap(SPEC, LocalEngine(SPEC, list(PEOPLE.values()), list(PEOPLE)))
    keeper.apply_batch(NEW.values(), [3], keys=NEW)
    metrics.assert_exact(keeper)
    lhs, rhs = next(iter(keeper.covers.pos))
    keeper.covers.pos.remove(lhs, rhs)
    with pytest.raises(AssertionError):
        metrics.assert_exact(keeper)


def test_unknown_options_are_refused():
    for wrong in ({"prune": "all"}, {"search": "x"}, {"order": "y"}, {"policy": "z"}, {"delete_view": "v"}):
        with pytest.raises(ValueError):
            Options(**wrong)


def test_delta_validation_prunes_alike(spark):
    """Pivots, whole keys and no pruning give the same verdicts where all held before the new rows."""
    r = random.Random(2)
    spec = RelationSpec("r", tuple("abcd"))
    old = [(i % 5, i % 5 * 3, r.randrange(3), i % 2) for i in range(60)]
    rows = old + [(r.randrange(7), r.randrange(16), r.randrange(3), r.randrange(2)) for _ in range(6)]
    first = {fd for lhs in range(16) for fd in ((lhs, x) for x in bits(15 & ~lhs)) if LocalEngine(spec, old).check({fd[0]: 1 << fd[1]}) == {}}
    cands = {}
    for lhs, rhs in first:
        cands[lhs] = cands.get(lhs, 0) | 1 << rhs
    encoded = spark.createDataFrame([(i, *x) for i, x in enumerate(rows)], "rid long, c0 long, c1 long, c2 long, c3 long")
    found = {p: validate.check_level(encoded, cands, 60, p) for p in ("key", "pivot", "none")}
    assert found["key"].keys() == found["pivot"].keys() == found["none"].keys() == LocalEngine(spec, rows).check(cands).keys() != set()
    with pytest.raises(ValueError):
        validate.violations(encoded, cands, 60, "other")


def test_several_windows_after_one_sort(spark):
    rows = spark.createDataFrame([(i, i % 3, i % 7, i % 2) for i in range(40)], "rid long, c0 long, c1 long, c2 long")
    each = [validate.neighbour_pairs(rows, 0, 3, w).collect() for w in (1, 2, 3)]
    assert sorted(map(str, validate.neighbour_pairs(rows, 0, 3, [1, 2, 3]).collect())) == sorted(str(x) for part in each for x in part)


def test_ablation_by_ratio_and_size(spark):
    sf = "/root/testdata/sf0.001"
    rows = experiments.ablation(spark, sf, "W6s", ratio=0.1).collect()
    assert len(rows) == 8 and {r.batch_size for r in rows} == {90} and rows[0].of_none == 1
    assert {r.batch_size for r in experiments.ablation_by_size(spark, sf, "W6s", (20, 50), 100).collect()} == {20, 50}
    assert experiments.ablation_over(spark, sf, ("W6s", "W1s"), 100, changes=200).columns == ["config", "W6s", "W1s"]


def test_shares_of_levels_and_rounds(spark):
    keeper, _ = experiments.Replay(spark, "/root/testdata/sf0.01", "W1s").run(100)
    levels, rounds = metrics.level_shares(spark, keeper).collect(), metrics.search_shares(spark, keeper).collect()
    assert levels and all(0 <= r.changed <= r.asked and r.share == r.changed / r.asked for r in levels)
    assert rounds and all(r.useful <= r.compared for r in rounds)


@pytest.mark.parametrize("bound", [0, 10**6])
def test_a_stream_on_tables(spark, monkeypatch, bound):
    """Small micro-batches pass through the driver, larger ones stay in tables; a replayed one changes nothing."""
    monkeypatch.setattr(streaming, "LOCAL_DELTA", bound)
    key = RelationSpec("people", SPEC.columns)
    start = spark.createDataFrame([(k, *v) for k, v in PEOPLE.items()], "k long, f string, l string, z long, c string")
    keeper = bootstrap(key, SparkEngine(spark, key, start, "k"))
    rows = [(k, "I", k, None, v, None) for k, v in NEW.items()] + [(0, "D", 3, PEOPLE[3], None, None)]
    changes = spark.createDataFrame(rows, change_schema(ROW))
    for _ in range(2):
        streaming.apply_changes(keeper, changes, 4)
        assert (set(keeper.covers.pos), set(keeper.covers.neg)) == FINAL and keeper.engine.n_rows == 5


def test_names_with_commas_are_kept(spark, tmp_path):
    spec = RelationSpec("r", ("a,b", "c"))
    keeper = bootstrap(spec, LocalEngine(spec, [(1, 1), (2, 1), (3, 2)]))
    keeper.save(spark, str(tmp_path))
    assert load_fds(spark, str(tmp_path), spec) == set(keeper.covers.pos) == brute([(1, 1), (2, 1), (3, 2)], 2)[0]


def test_a_replay_takes_histories_of_any_length(spark, monkeypatch):
    monkeypatch.setitem(experiments.WORKLOADS, "long", Workload(events, 500, None, 1, 0))
    monkeypatch.setattr(experiments, "READ_ROWS", 3000)
    replay = experiments.Replay(spark, "/root/testdata/sf0.01", "long")
    assert replay.history.n0 + replay.history.ops > 2_000_000
    values = [tuple(r)[1:] for r in replay.numbered.orderBy("i").collect()]
    assert len(replay.rows) == len(values)
    for a in range(replay.history.spec.m):
        assert len({(r[a], replay.rows[k][a]) for k, r in enumerate(values)}) == len({r[a] for r in values}) == replay.rows.widths[a]
    keeper, _ = replay.run(100, changes=1500)
    metrics.assert_exact(keeper)


def test_indexed_rows_answer_alike(monkeypatch):
    rnd = random.Random(7)
    monkeypatch.setattr(engines, "INDEXED_ROWS", 0)
    for trial in range(12):
        monkeypatch.setattr(engines, "CLUSTER_ROWS", (0, 2, 40)[trial % 3])
        m, n, size = rnd.choice((3, 5)), rnd.choice((40, 200)), rnd.choice((1, 9, 40))
        codes = np.array([[k, *(k // 3 if c == 1 else rnd.randrange(1 + c * trial) for c in range(1, m))] for k in range(n)], "i4")
        rows = experiments.CodedRows(codes, [int(c.max()) + 1 for c in codes.T])
        history = DonorHistory(RelationSpec("r", tuple(f"c{i}" for i in range(m))), n * 3 // 5, 400, rnd.choice((43, 400)), 30)
        for options in (Options(), Options(order="inserts_first"), Options(delete_view="survivors")):
            keeper = bootstrap(history.spec, LocalEngine.of_codes(history.spec, codes[: history.n0], rows.widths), options)
            for ins, keys, gone in history.batches(rows, size):
                keeper.apply_batch(ins, gone, keys=keys)
            metrics.assert_exact(keeper)
    many = np.arange(30_000) % np.array([[30_000], [7], [2]])
    engine = LocalEngine.of_codes(RelationSpec("r", ("a", "b", "c")), many.T, [30_000, 7, 2])
    first = engine.insert([(1, 1, 1)], [30_000])
    before = engine.counters["rows_examined"]
    monkeypatch.setattr(engines, "CLUSTER_ROWS", 4096)
    assert engine.check({0b001: 0b110, 0b110: 0b000}, first) == {} and engine.counters["rows_examined"] - before == 4


def test_what_a_check_found_is_kept(monkeypatch):
    """A check over all rows meets those that came since the last one; deleted pairs of proof are no proof."""
    rnd = random.Random(11)
    n = 30_000
    codes = np.array([[k, k % 700, k % 7, rnd.randrange(5)] for k in range(n)], "i4")
    engine = LocalEngine.of_codes(RelationSpec("r", tuple("abcd")), codes, [n, 700, 7, 5])
    cands = {0b0001: 0b1110, 0b0010: 0b1100}
    first = engine.check(cands)
    assert set(first) == {(0b0010, 3)}
    engine.insert([(5, 5, 5, 0)], [n])
    engine.drop([5])
    before = engine.counters["rows_examined"]
    again = engine.check(cands)
    assert set(again) == set(first) and engine.counters["rows_examined"] - before < 10_000
    engine.insert([(6, 8, 2, 0), (7, 0, 6, 0)], [n + 1, n + 2])
    assert set(engine.check(cands)) >= {(0b0001, 1), (0b0001, 2), (0b0010, 2)}
    rows = experiments.CodedRows(codes, [n, 700, 7, 5])
    history = DonorHistory(RelationSpec("r", tuple("abcd")), 25_000, 600, 10, 6)
    keeper = bootstrap(history.spec, LocalEngine.of_codes(history.spec, codes[: history.n0], rows.widths), Options(order="inserts_first"))
    for i, (ins, keys, gone) in enumerate(history.batches(rows, 100)):
        keeper.apply_batch(ins, gone, keys=keys)
        asked = sum(x[2] for x in keeper.log[-1].levels if x[0] == "deletes")
        assert i == 0 or asked < 60  # what the inserts broke for a while is not looked for level by level
    metrics.assert_exact(keeper)
    monkeypatch.setattr(engines, "INDEXED_ROWS", 0)
    for trial in range(3):
        monkeypatch.setattr(engines, "CLUSTER_ROWS", (0, 3, 40)[trial % 3])
        codes = np.array([[k, k // 3, *(rnd.randrange(1 + c * trial) for c in range(2, 5))] for k in range(120)], "i4")
        rows = experiments.CodedRows(codes, [int(c.max()) + 1 for c in codes.T])
        history = DonorHistory(RelationSpec("r", tuple("abcde")), 70, 300, rnd.choice((43, 400)), 60)
        for options in (*ablation_grid().values(), Options(order="inserts_first", cluster_pruning=False)):
            keeper = bootstrap(history.spec, LocalEngine.of_codes(history.spec, codes[: history.n0], rows.widths), options)
            for ins, keys, gone in history.batches(rows, rnd.choice((10, 50))):
                keeper.apply_batch(ins, gone, keys=keys)
                assert set(keeper.covers.pos) == set(discover_hybrid(history.spec, LocalEngine(history.spec, keeper.engine._codes[:, keeper.engine._live()].T.tolist())).pos)


def test_batches_on_tables_come_as_hashes(spark):
    """Rows are hashed once for the whole history: no job a batch where the driver holds the relation, and codes that two values share are told apart."""
    local, _ = experiments.Replay(spark, "/root/testdata/sf0.01", "W1s").run(100, changes=800)
    for settings in ({}, {"code_space": 16}):
        keeper, _ = experiments.Replay(spark, "/root/testdata/sf0.01", "W1s", on_spark=True, **settings).run(100, changes=800)
        assert len(keeper.log) == 8 and set(keeper.covers.pos) == set(local.covers.pos) and set(keeper.covers.neg) == set(local.covers.neg)
        assert sum(b.counters["spark_jobs"] for b in keeper.log) == 0


def test_announced_batches_start_no_jobs(spark, monkeypatch):
    """Of batches that are waiting one pass finds what the tables hold of them, also where the driver does not hold the relation."""
    monkeypatch.setattr(experiments, "LOCAL_DELTA", 3000)
    local, _ = experiments.Replay(spark, "/root/testdata/sf0.01", "W6s").run(20)
    for settings in ({"cache_cells": 24_000, "log_rows": 300}, {"cache_cells": 24_000, "code_space": 1 << 18}):
        keeper, _ = experiments.Replay(spark, "/root/testdata/sf0.01", "W6s", on_spark=True, **settings).run(20)
        assert not keeper.engine.complete and set(keeper.covers.pos) == set(local.covers.pos) and set(keeper.covers.neg) == set(local.covers.neg)
        assert len(keeper.log) == 50 and sum(b.counters["spark_jobs"] for b in keeper.log) == 0


def test_keys_ahead_against_brute_force():
    rnd = random.Random(5)
    for trial in range(20):
        m = rnd.choice((2, 4))
        wanted, rows = (np.array([[rnd.randrange(1 + 3 * c) for c in range(m)] for _ in range(n)], "i8") for n in (30, 80))
        lists = rnd.sample(range(1 << m), 3)
        keys = validate.KeysAhead(wanted, lists)
        picked = np.concatenate([keys.pick(part) for part in (rows[: 10 * trial % 80], rows[10 * trial % 80 :])])
        for lhs in lists:
            at = [i for i in range(m) if lhs >> i & 1]
            have = lambda some: {tuple(r) for r in some[:, at].tolist()}  # noqa: B023, E731
            assert have(rows) & have(wanted) == have(rows[picked]) & have(wanted)
            assert keys.there()[lhs].tolist() == [tuple(r) in have(rows) for r in wanted[:, at].tolist()]


def test_batches_are_announced_again_when_other_left_sides_hold():
    class Told:
        counters, seen = {"spark_jobs": 0}, []

        def expect(self, rows, keys, gone, lists):
            self.seen.append((len(rows), sorted(lists)))

    replay = experiments.Replay.__new__(experiments.Replay)
    replay.on_spark, replay.rows = True, [(k, k) for k in range(40)]
    history = DonorHistory(RelationSpec("r", ("a", "b")), 10, 30, 1000, 0)
    keeper = SimpleNamespace(engine=Told(), covers=SimpleNamespace(pos={(1, 1)}))
    got = []
    for k, batch in enumerate(replay._batches(keeper, history, 3)):
        got += batch[1]
        if k == 1:
            keeper.covers.pos = {(2, 0)}
        if 1 <= k <= 4:
            keeper.engine.counters["spark_jobs"] += 1
    assert got == list(range(10, 40))
    assert keeper.engine.seen == [(30, [1]), (15, [2])]


def test_whole_histories_run_as_tasks(spark):
    """Each of several options is a task of its own, with the results of one after the other on the driver."""
    replay = experiments.Replay(spark, "/root/testdata/sf0.01", "W1s")
    options = [Options(), Options(order="inserts_first"), Options.basic()]
    for found in (False, True):
        replay.fds, want = None, []
        for o in options:
            replay.fds = replay.fds if found else None
            keeper, _ = replay.run(100, o)
            want.append((keeper.covers.flips, keeper.engine.counters["validations"], set(keeper.covers.pos)))
        replay.fds = None
        assert experiments.ends(replay, 100, options, found) == want


def test_neighbours_are_found_through_indexes(monkeypatch):
    """The rows next to a batch are those of touched clusters, as marks over all rows give them, without a pass over the rows."""
    rnd, many = random.Random(3), 30_000
    codes = np.array([[k, k // 2, rnd.randrange(3), rnd.randrange(40), rnd.randrange(9000)] for k in range(many)], "i4")
    engine = LocalEngine.of_codes(RelationSpec("r", tuple("abcde")), codes, [many, many, 3, 40, 9000])
    for step, made in enumerate((False, True, True)):
        engine.drop(rnd.sample(engine._live().tolist(), 50))
        first = engine.insert([(step, step, rnd.randrange(3), rnd.randrange(40), rnd.randrange(9000)) for _ in range(30)], [many + 30 * step + k for k in range(30)])
        if made:
            engine._make_base(first)
        passes = []
        monkeypatch.setattr(engine, "_touched_by", lambda *_: passes.append(1))
        got = [engine._neighbourhood(first, a) for a in range(5)]
        monkeypatch.undo()
        assert not passes
        for a in range(5):
            mark, n = engine._touched_by(first, a)
            for k in range(1, 5):
                if n <= engines.CLUSTER_ROWS:
                    break
                mark = mark & engine._touched_by(first, (a + k) % 5)[0]
                n = int(mark.sum())
            assert got[a].tolist() == np.flatnonzero(mark).tolist()
