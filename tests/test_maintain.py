import random
from dataclasses import replace

import pytest
from depkeeper.covers import children, parents
from depkeeper.engines import LocalEngine
from depkeeper.spark_engine import SparkEngine
from depkeeper.maintain import Maintainer, Options, ablation_grid, bootstrap, discover_hybrid, discover_induction, discover_levelwise
from depkeeper.operators import validate
from depkeeper.relation import RelationSpec
from depkeeper.sources.changes import DonorHistory
from test_covers import START, fds

#: The worked example: four rows, of which the third goes while two come.
PEOPLE = {1: ("Max", "Jones", 14482, "Potsdam"), 2: ("Max", "Miller", 14482, "Potsdam"), 3: ("Max", "Jones", 10115, "Berlin"), 4: ("Anna", "Scott", 13591, "Berlin")}
NEW = {5: ("Marie", "Scott", 14467, "Potsdam"), 6: ("Marie", "Gray", 14469, "Potsdam")}
SPEC = RelationSpec("people", ("f", "l", "z", "c"))
FINAL = fds("z>f z>c f>c fl>z lc>f lc>z"), fds("fzc>l fc>z l>f l>z l>c c>f")


def brute(rows, m):
    pos, neg = set(), set()
    for rhs in range(m):
        valid = {}
        for lhs in (x for x in range(1 << m) if not x >> rhs & 1):
            seen = {}
            valid[lhs] = all(seen.setdefault(tuple(r[i] for i in range(m) if lhs >> i & 1), r[rhs]) == r[rhs] for r in rows)
        pos |= {(x, rhs) for x, ok in valid.items() if ok and not any(valid[p] for p in parents(x))}
        neg |= {(x, rhs) for x, ok in valid.items() if not ok and all(valid[c] for c in children(x, m) if not c >> rhs & 1)}
    return pos, neg


@pytest.mark.parametrize("options", [Options(), Options.basic(), Options(order="inserts_first"), Options(delete_view="survivors")])
def test_worked_example(options):
    keeper = bootstrap(SPEC, LocalEngine(SPEC, list(PEOPLE.values()), list(PEOPLE)), options)
    assert set(keeper.covers.pos) == START
    out = keeper.apply_batch(NEW.values(), [3], keys=NEW)
    assert (set(keeper.covers.pos), set(keeper.covers.neg)) == FINAL
    assert out.appeared == fds("f>c fl>z lc>f") and out.vanished == fds("l>f fc>z")


def test_worked_example_in_steps():
    keeper = bootstrap(SPEC, LocalEngine(SPEC, list(PEOPLE.values()), list(PEOPLE)))
    keeper.apply_batch(NEW.values(), [], keys=NEW)
    assert set(keeper.covers.pos) == fds("z>f z>c lc>f lc>z") and set(keeper.covers.neg) == fds("fzc>l fl>z fl>c fc>z l>f c>f")
    keeper.apply_batch([], [3])
    assert (set(keeper.covers.pos), set(keeper.covers.neg)) == FINAL


CONFIGS = list(ablation_grid().items()) + [
    ("default", Options()), ("survivors", Options(delete_view="survivors")), ("inserts first", Options(order="inserts_first")), ("pivot", Options(prune="pivot")),
    ("no search", Options(search="off")), ("all partners", Options(search="all_partners", switch_ratio=0.0)), ("eager", Options(switch_ratio=0.0, dfs_ratio=0.0, dfs_sample=1.0, search_stop_ratio=0.0, max_window=5)),
]


@pytest.mark.parametrize("name,options", CONFIGS)
def test_every_configuration_is_exact_after_every_batch(name, options):
    r = random.Random(name)
    for trial in range(12):
        m = 5
        spec = RelationSpec("r", tuple("abcde"), null_mode="equal")
        rows, count = {}, 0

        def some(n):
            nonlocal count
            out = {}
            for _ in range(n):
                count += 1
                out[count] = tuple(r.choice([None, 1, 2, 3]) if i else r.randrange(6) for i in range(m))
            return out

        rows |= some(r.randrange(12))
        keeper = bootstrap(spec, LocalEngine(spec, list(rows.values()), list(rows)), replace(options, seed=trial))
        for _ in range(6):
            gone, new = r.sample(sorted(rows), min(len(rows), r.randrange(5))), some(r.randrange(5))
            rows = {k: v for k, v in rows.items() if k not in gone} | new
            keeper.apply_batch(new.values(), gone, keys=new)
            assert (set(keeper.covers.pos), set(keeper.covers.neg)) == brute(rows.values(), m)
            for (lhs, rhs), (a, b) in keeper.covers.witness.items():
                assert keeper.engine.alive(a) and keeper.engine.alive(b)
                (mask,) = keeper.engine.agree([(a, b)])
                assert mask & lhs == lhs and not mask >> rhs & 1


def test_edges():
    spec = RelationSpec("r", ("a", "b", "c"))
    for rows in ([], [(1, 2, 3)], [(1, 2, 3)] * 3, [(1, k, float("nan")) for k in range(4)], [(0.0, None, 1), (-0.0, None, 2), (0.0, 5, None)]):
        keeper = bootstrap(spec, LocalEngine(spec, rows, range(len(rows))))
        plain = [tuple("nan" if x != x else x for x in r) for r in rows]
        assert (set(keeper.covers.pos), set(keeper.covers.neg)) == brute(plain, 3)
    keeper = bootstrap(spec, LocalEngine(spec))
    keeper.apply_batch([(1, 1, 1), (1, 2, 1)], [], keys=[1, 2])
    assert set(keeper.covers.pos) == brute([(1, 1, 1), (1, 2, 1)], 3)[0]
    keeper.apply_batch([], [1, 2])
    assert set(keeper.covers.pos) == {(0, 0), (0, 1), (0, 2)} and not len(keeper.covers.neg)


def test_a_batch_is_applied_once():
    keeper = bootstrap(SPEC, LocalEngine(SPEC, list(PEOPLE.values()), list(PEOPLE)))
    first = keeper.apply_batch(NEW.values(), [3], batch_id=7, keys=NEW)
    assert keeper.apply_batch(NEW.values(), [3], batch_id=7, keys=NEW) is first and keeper.engine.n_rows == 5


def test_distinct_nulls():
    spec = RelationSpec("r", ("a", "b"), null_mode="distinct")
    assert set(bootstrap(spec, LocalEngine(spec, [(None, 1), (None, 2)])).covers.pos) == {(0b01, 1), (0b10, 0)}


def test_batch_sizes_and_strategies_end_alike():
    rows = [(i, i % 7, i % 3, (i * i) % 11, i % 2) for i in range(400)]
    spec = RelationSpec("r", tuple("abcde"))
    history = DonorHistory(spec, 150, 600, 300, 100)
    ends = set()
    for size in (7, 100, 600):
        for options in (Options(), Options.basic()):
            keeper = bootstrap(spec, LocalEngine(spec, rows[:150], range(150)), options)
            for ins, keys, gone in history.batches(rows, size):
                keeper.apply_batch(ins, gone, keys=keys)
            ends.add((frozenset(keeper.covers.pos), frozenset(keeper.covers.neg)))
    assert len(ends) == 1


def test_pruning_examines_less():
    rows = [(i, i % 50, i % 20, i % 4) for i in range(2000)]
    spec = RelationSpec("r", tuple("abcd"))
    work = {}
    for name, prune in (("none", False), ("key", True)):
        keeper = bootstrap(spec, LocalEngine(spec, rows, range(2000)), Options(cluster_pruning=prune))
        at = dict(keeper.engine.counters)
        keeper.apply_batch([(3000 + k, 1, 1, 1) for k in range(5)], [], keys=range(3000, 3005))
        work[name] = keeper.engine.counters["rows_examined"] - at["rows_examined"]
    assert work["key"] < work["none"] / 5


def test_spark_engine_gives_the_same_covers(spark):
    r = random.Random(9)
    spec = RelationSpec("r", tuple("kabc"), "k")
    rows = {k: (k, r.randrange(3), r.choice([None, "x", "y"]), float(r.randrange(4))) for k in range(12)}
    schema = "k long, a int, b string, c double"
    keeper = bootstrap(spec, SparkEngine(spark, spec, spark.createDataFrame(list(rows.values()), schema)), Options(max_window=2))
    assert set(keeper.covers.pos) == brute(rows.values(), 4)[0]
    for step in range(2):
        gone, new = r.sample(sorted(rows), 3), {100 * (step + 1) + k: (100 * (step + 1) + k, r.randrange(3), r.choice([None, "x", "new"]), float(r.randrange(5))) for k in range(4)}
        rows = {k: v for k, v in rows.items() if k not in gone} | new
        keeper.apply_batch(new.values(), gone)
        assert (set(keeper.covers.pos), set(keeper.covers.neg)) == brute(rows.values(), 4)
        assert keeper.engine.n_rows == len(rows)


def test_static_discoverers_agree(spark):
    r = random.Random(3)
    rows = [tuple(r.randrange(n) for n in (9, 3, 4, 2)) for _ in range(15)]
    spec = RelationSpec("r", tuple("abcd"))
    want = brute(rows, 4)[0]
    local = LocalEngine(spec, rows)
    assert set(discover_hybrid(spec, local).pos) == set(discover_levelwise(spec, local).pos) == want
    engine = SparkEngine(spark, spec, spark.createDataFrame(rows, "a long, b long, c long, d long"))
    masks = [validate.join_mask(x.mask) for x in validate.all_pair_agree_sets(engine.rows, 4).collect()]
    assert set(discover_induction(spec, masks)) == want
    assert set(Maintainer(spec, local, want).covers.neg) == brute(rows, 4)[1]


def test_untouched_columns_are_left_alone():
    """Updates in place, with the mask of what they touched and without: the same covers, with fewer validations over all trials."""
    work = [0, 0]
    for trial in range(40):
        r = random.Random(trial)
        m = r.randrange(3, 6)
        spec = RelationSpec("r", tuple("abcde"[:m]))
        rows = {k: tuple(r.randrange(n + 2) for n in range(m)) for k in range(10)}
        keepers = [bootstrap(spec, LocalEngine(spec, list(rows.values()), list(rows))) for _ in range(2)]
        for _ in range(6):
            touched = sorted(r.sample(range(m), r.randrange(1, 3)))
            new = {}
            for k in r.sample(sorted(rows), 3):
                row = list(rows[k])
                for i in touched:
                    row[i] = r.randrange(4)
                new[k] = tuple(row)
            rows |= new
            keepers[0].apply_batch(new.values(), new, keys=new)
            keepers[1].apply_batch(new.values(), new, keys=new, touched=sum(1 << i for i in touched))
            want = brute(rows.values(), m)
            assert all((set(k.covers.pos), set(k.covers.neg)) == want for k in keepers), trial
        work = [w + k.engine.counters["validations"] for w, k in zip(work, keepers, strict=True)]
    assert work[1] < work[0]


def test_declared_keys_are_not_validated():
    rows = [(i, i % 5, i % 3) for i in range(30)]
    spec = RelationSpec("r", tuple("abc"))
    keeper = bootstrap(spec, LocalEngine(spec, rows, range(30)), Options(keys=(1,)))
    keeper.apply_batch([(i, i % 7, i % 2) for i in range(30, 50)], range(5), keys=range(30, 50))
    assert set(keeper.covers.pos) == brute(rows[5:] + [(i, i % 7, i % 2) for i in range(30, 50)], 3)[0]


def test_inserts_first_updates_delete_the_old_row(spark):
    """An update's two rows have one key: the delete means the one that was there before the batch."""
    spec = RelationSpec("r", tuple("kab"), "k")
    rows = {k: (k, k % 3, k % 2) for k in range(8)}
    new = {k: (k, 7, k % 2) for k in (1, 2, 3)}
    want = brute((rows | new).values(), 3)
    engines = LocalEngine(spec, list(rows.values()), list(rows)), SparkEngine(spark, spec, spark.createDataFrame(list(rows.values()), "k long, a long, b long"))
    for engine in engines:
        for _ in range(2):
            keeper = bootstrap(spec, engine, Options(order="inserts_first"))
            keeper.apply_batch(new.values(), new)
            assert (set(keeper.covers.pos), set(keeper.covers.neg)) == want and engine.n_rows == 8


def test_scattered_groups_are_the_sorted_ones(monkeypatch):
    """Many rows are grouped without a sort; verdicts do not depend on it, in dense and in sparse keys, and each pair is a violation."""
    from depkeeper import engines

    r = random.Random(4)
    spec = RelationSpec("r", tuple("abcdef"))
    rows = [(i, r.randrange(3000), r.randrange(2500), r.randrange(40), (i // 2) * 7, i % 9) for i in range(6000)]
    engine = LocalEngine(spec, rows, range(6000))
    engine.delete(range(0, 6000, 11))
    cands = {lhs: 0b111111 & ~lhs for lhs in range(63)}
    scattered = engine.check(cands)
    monkeypatch.setattr(engines, "SCATTER_ROWS", 10**9)
    assert set(scattered) == set(engine.check(cands))
    for (lhs, rhs), (a, b) in scattered.items():
        (mask,) = engine.agree([(a, b)])
        assert engine.alive(a) and engine.alive(b) and mask & lhs == lhs and not mask >> rhs & 1
