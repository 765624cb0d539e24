import random

import pytest
from depkeeper.engines import LocalEngine
from depkeeper.maintain import ChangesRejected, Options, bootstrap, reopen
from depkeeper.metrics import assert_exact, state_bytes
from depkeeper.operators import validate
from depkeeper.relation import RelationSpec
from depkeeper.spark_engine import SparkEngine
from pyspark.sql import functions as F
from pyspark.sql import types as T
from test_maintain import brute

SCHEMA = "k long, a int, b string, c double"
SPEC = RelationSpec("r", tuple("kabc"), "k")


def some(r, first, n):
    return {k: (k, r.randrange(3), r.choice([None, "x", "y", "z"]), float(r.randrange(4))) for k in range(first, first + n)}


def changes(r, rows, step):
    gone = r.sample(sorted(rows), min(len(rows), 3))
    new = some(r, 100 * (step + 1), 4)
    changed = {k: (k, rows[k][1], "changed", rows[k][3]) for k in gone[:1]}  # an update has one key
    return gone, new | changed


SETTINGS = [
    {"cache_cells": 0, "bucket_cells": 3, "log_rows": 3, "hot": 2},
    {"cache_cells": 16, "bucket_cells": 4, "log_rows": 9, "hot": 1},
    {"cache_cells": 0, "log_rows": 1000, "code_space": 8},
    {"code_space": 4, "log_rows": 2},
]


@pytest.mark.parametrize("settings", SETTINGS)
def test_tables_logs_and_index_give_exact_covers(spark, settings):
    r = random.Random(str(settings))
    rows = some(r, 0, 14)
    keeper = bootstrap(SPEC, SparkEngine(spark, SPEC, spark.createDataFrame(list(rows.values()), SCHEMA), **settings))
    for step in range(2):
        gone, new = changes(r, rows, step)
        rows = {k: v for k, v in rows.items() if k not in gone} | new
        keeper.apply_batch(new.values(), gone)
        assert (set(keeper.covers.pos), set(keeper.covers.neg)) == brute(rows.values(), 4), step
        assert keeper.engine.n_rows == len(rows) and keeper.engine.locate(rows).keys() == rows.keys()
        assert not keeper.engine.locate(set(gone) - set(new))


@pytest.mark.parametrize("engine", ["local", "spark", "tables"])
def test_keys_are_looked_up_before_anything_changes(spark, engine):
    rows = [(1, 1, "x", 0.0), (2, 1, "y", 0.0), (3, 2, "x", 0.0)]

    def make(policy):
        e = LocalEngine(SPEC, rows) if engine == "local" else SparkEngine(spark, SPEC, spark.createDataFrame(rows, SCHEMA), cache_cells=0 if engine == "tables" else 1000)
        return bootstrap(SPEC, e, Options(policy=policy))

    keeper = make("strict")
    before = set(keeper.covers.pos)
    for ins, gone, counts in (
        ([], [1, 99], {"unknown_keys": 1}), ([], [1, 1], {"unknown_keys": 1}), ([(2, 5, "q", 1.0)], [], {"repeated_keys": 1}),
        ([(7, 5, "q", 1.0), (7, 6, "q", 1.0)], [3], {"repeated_keys": 1}), ([(None, 5, "q", 1.0)], [None], {"null_keys": 2}),
    ):
        with pytest.raises(ChangesRejected) as e:
            keeper.apply_batch(ins, gone, batch_id=1)
        assert e.value.counts == counts and set(keeper.covers.pos) == before and keeper.engine.n_rows == 3
    keeper.apply_batch([(2, 5, "q", 1.0)], [1, 2], batch_id=1)  # the corrected batch
    assert set(keeper.covers.pos) == brute([(3, 2, "x", 0.0), (2, 5, "q", 1.0)], 4)[0] and keeper.engine.n_rows == 2
    keeper = make("lenient")
    out = keeper.apply_batch([(2, 5, "q", 1.0), (None, 0, "q", 1.0), (8, 8, "q", 1.0)], [1, 99, 1])
    assert out.ignored == {"unknown_keys": 2, "repeated_keys": 1, "null_keys": 1}
    assert set(keeper.covers.pos) == brute([rows[1], rows[2], (8, 8, "q", 1.0)], 4)[0] and keeper.engine.n_rows == 3


def test_a_killed_maintainer_is_reopened(spark, tmp_path):
    """Cut off between the write of its data and its entry, a batch counts as not applied and is replayed."""
    r = random.Random(5)
    rows = some(r, 0, 12)
    path, settings = f"file://{tmp_path}/state", {"cache_cells": 20, "bucket_cells": 8, "log_rows": 6, "hot": 4}
    keeper = bootstrap(SPEC, SparkEngine(spark, SPEC, spark.createDataFrame(list(rows.values()), SCHEMA), path=path, **settings))
    schema = keeper.engine.schema
    for step in range(3):
        gone, new = changes(r, rows, step)
        after = {k: v for k, v in rows.items() if k not in gone} | new

        def die(*_):
            raise OSError("killed")

        keeper.engine.folder.put = die
        with pytest.raises(OSError):
            keeper.apply_batch(new.values(), gone, batch_id=step)
        keeper = reopen(spark, SPEC, schema, path, **settings)
        assert (set(keeper.covers.pos), set(keeper.covers.neg)) == brute(rows.values(), 4), step
        keeper.apply_batch(new.values(), gone, batch_id=step)
        rows = after
        keeper = reopen(spark, SPEC, schema, path, **settings)
        assert (set(keeper.covers.pos), set(keeper.covers.neg)) == brute(rows.values(), 4), step
        again = keeper.apply_batch(new.values(), gone, batch_id=step)  # delivered once more
        assert not again.appeared and keeper.engine.n_rows == len(rows)
        for (lhs, rhs), pair in keeper.covers.witness.items():
            (mask,) = keeper.engine.agree([pair])
            assert mask & lhs == lhs and not mask >> rhs & 1
    assert len(keeper._done) <= 64 and len(keeper.engine._dead) <= 6 + 3
    assert sum(state_bytes(keeper.engine).values()) > 0


def wide_rows(spark, n):
    return spark.range(n).select(F.col("id").alias("k"), (F.col("id") % 97).cast("int").alias("a"), F.concat(F.lit("v"), (F.col("id") / 3).cast("long")).alias("b"), (F.col("id") % 13).cast("double").alias("c"))


def test_a_batch_costs_the_batch(spark):
    """The same batch on ten times the rows: rows read and bytes written do not follow the relation."""
    work = {}
    for n in (4_000, 40_000):
        keeper = bootstrap(SPEC, SparkEngine(spark, SPEC, wide_rows(spark, n), cache_cells=4_000, bucket_cells=1_000))
        out = keeper.apply_batch([(10**6 + i, i % 97, f"v{i}", float(i % 13)) for i in range(20)], list(range(50, 60)))
        work[n] = out.counters
        assert out.counters["spark_jobs"] <= 12
    assert work[40_000]["rows_examined"] < 3 * work[4_000]["rows_examined"]
    assert work[40_000]["bytes_written"] < 2 * work[4_000]["bytes_written"]


def test_large_batches_stay_in_tables(spark):
    r = random.Random(8)
    rows = some(r, 0, 20)
    keeper = bootstrap(SPEC, SparkEngine(spark, SPEC, spark.createDataFrame(list(rows.values()), SCHEMA), cache_cells=12))
    for step in range(2):
        gone, new = changes(r, rows, step)
        rows = {k: v for k, v in rows.items() if k not in gone} | new
        out = keeper.apply_tables(spark.createDataFrame(list(new.values()), SCHEMA), spark.createDataFrame([(k,) for k in gone], "k long"), batch_id=step)
        assert out.n_changes == len(gone) + len(new)
        assert (set(keeper.covers.pos), set(keeper.covers.neg)) == brute(rows.values(), 4), step
        gone, new = changes(r, rows, 10 + step)
        rows = {k: v for k, v in rows.items() if k not in gone} | new
        keeper.apply_batch(new.values(), gone)
        assert (set(keeper.covers.pos), set(keeper.covers.neg)) == brute(rows.values(), 4), step
    assert_exact(keeper)


NESTED = T.StructType([T.StructField("id", T.LongType()), T.StructField("v", T.ArrayType(T.StructType([T.StructField("t", T.TimestampNTZType()), T.StructField("x", T.DoubleType())]))), T.StructField("m", T.MapType(T.StringType(), T.DoubleType()))])


@pytest.mark.parametrize("null_mode", ["equal", "distinct"])
def test_nested_values_are_compared_whole(spark, null_mode):
    """Microseconds inside arrays count, the sign of zero and the order of a map's entries do not, and a null array is null."""
    from datetime import datetime

    t, u = datetime(2024, 1, 1, 0, 0, 0, 1), datetime(2024, 1, 1, 0, 0, 0, 2)
    rows = [(1, [(t, 0.0)], {"a": 1.0, "b": 0.0}), (2, [(u, 0.0)], {"b": -0.0, "a": 1.0}), (3, [(t, -0.0)], {"a": 1.0}), (4, None, None), (5, None, None), (6, [], {}), (7, [None], {"a": None})]
    same = lambda i, x: ("null", i if null_mode == "distinct" else 0) if x is None else x
    codes = [(1, 1, 1), (2, 2, 1), (3, 1, 2), (4, same(4, None), same(4, None)), (5, same(5, None), same(5, None)), (6, 6, 6), (7, 7, 7)]
    spec = RelationSpec("n", ("id", "v", "m"), null_mode=null_mode)
    want = brute(codes, 3)
    df = spark.createDataFrame(rows, NESTED)
    for engine in (SparkEngine(spark, spec, df), SparkEngine(spark, spec, df, cache_cells=0), LocalEngine(spec, [tuple(r) for r in df.collect()])):
        keeper = bootstrap(spec, engine)
        assert (set(keeper.covers.pos), set(keeper.covers.neg)) == want


def test_one_candidate_ends_at_its_first_violation(spark):
    engine = SparkEngine(spark, SPEC, wide_rows(spark, 3000), cache_cells=400)
    local = LocalEngine(SPEC, [tuple(x) for x in wide_rows(spark, 3000).collect()])
    for lhs, rhs, holds in ((0b0010, 3, False), (0b0001, 1, True), (0b0100, 0, False), (0, 1, False)):
        for e in (engine, local):
            pair = e.check_one(lhs, rhs)
            assert (pair is None) == holds
            if pair:
                (mask,) = e.agree([pair])
                assert mask & lhs == lhs and not mask >> rhs & 1
    before = local.counters["rows_examined"]
    local.check_one(0, 1)
    assert local.counters["rows_examined"] - before < 3000


def test_left_sides_are_validated_on_dealt_rows(spark, monkeypatch):
    """Rows are dealt by a column that left sides share, once, and none is multiplied by left sides; values too frequent for a task are counted in aggregates."""
    df = spark.range(3000).selectExpr("id as k", "id % 50 as a", "pmod(hash(id), 7) as b", "if(id % 5 = 0, null, id % 10) as c", "id % 2 as d")
    spec = RelationSpec("r", ("k", "a", "b", "c", "d"))
    local = LocalEngine(spec, [tuple(r) for r in df.collect()])
    cands = {lhs: 31 & ~lhs for lhs in range(31)}
    shuffled = []
    level = validate.check_level
    monkeypatch.setattr(validate, "check_level", lambda rows, part, *x: shuffled.extend(part) or level(rows, part, *x))
    for most, left in ((1_000_000, {0}), (500, {0, 8, 16, 24})):
        monkeypatch.setattr("depkeeper.spark_engine.DEALT_ROWS", most)
        shuffled.clear()
        engine = SparkEngine(spark, spec, df, cache_cells=0, indexed=False)
        found = engine.check(cands)
        assert found.keys() == local.check(cands).keys() and set(shuffled) == left
        pairs = list(found)
        for (lhs, rhs), mask in zip(pairs, engine.agree([found[x] for x in pairs]), strict=True):
            assert mask & lhs == lhs and not mask >> rhs & 1
        assert engine._dealt[1] and not engine.folder.exists("runs/0/clusters")
        engine.end_batch()
        assert not engine._dealt[1]


def test_entries_are_written_without_hadoop_on_local_file_systems(spark, tmp_path):
    """Hadoop starts processes for each file that it makes there, and makes one of checksums beside it."""
    rows = spark.createDataFrame([(k, k % 3, "x", 0.0) for k in range(6)], SCHEMA)
    keeper = bootstrap(SPEC, SparkEngine(spark, SPEC, rows, path=f"file://{tmp_path}/r"))
    (tmp_path / "r" / "log").mkdir(exist_ok=True)
    (tmp_path / "r" / "log" / ".3.json.crc").write_bytes(b"of another file")
    for k in (6, 7):
        keeper.apply_batch([(k, 1, "x", 0.0)], [k - 6])
    assert sorted(f.name for f in (tmp_path / "r" / "log").iterdir()) == ["2.json", "3.json"]
    again = reopen(spark, SPEC, rows.schema, f"file://{tmp_path}/r")
    assert set(again.covers.pos) == set(keeper.covers.pos) and again.engine.n_rows == 6 and again.batch_id == 2
