"""The operators around the methods, on small fixtures."""

from depkeeper import consumers, relation
from depkeeper.operators import validate
from depkeeper.plans import lattice
from depkeeper.relation import RelationSpec
from depkeeper.sources import changes
from pyspark.sql import functions as F


def rows(df, *order):
    return [tuple(r) for r in df.orderBy(*(order or df.columns)).collect()]


def test_ordered_codes_and_clusters_with_nulls(spark):
    df = spark.createDataFrame([(0, "b"), (1, None), (2, "a"), (3, "b")], "id long, v string")
    assert rows(relation.ordered_codes(df, "v"), "code") == [(None, 0), ("a", 1), ("b", 2)]
    assert rows(relation.ordered_codes(df.where("false"), "v")) == []
    assert rows(relation.cluster_arrays(df, "v", "id", 2), "value", "part") == [(None, 0, [1]), ("a", 1, [2]), ("b", 0, [0]), ("b", 1, [3])]
    assert rows(relation.largest_clusters(df, RelationSpec("r", ("id", "v")), 1), "attr") == [("v", "=b", 2)]


def test_violation_reports(spark):
    df = spark.createDataFrame([(1, "x", "p"), (2, "x", "p"), (3, "x", "q"), (4, "y", "p"), (5, None, "p"), (6, None, None)], "id long, a string, b string")
    assert rows(validate.violating_pairs(df, ["a"], "b", "id")) == [(None, 5, 6), ("x", 1, 3)]
    assert rows(validate.top_violations(df, ["a"], "b", 1)) == [("x", 2, 3)]
    assert rows(validate.group_histograms(df, ["a"], "b"), "a") == [(None, {"p": 1}), ("x", {"p": 2, "q": 1}), ("y", {"p": 1})]


def test_neighbours_both_ways(spark):
    df = spark.createDataFrame([(k, k % 3 or None, [None, "u", "v"][k * k % 7 % 3]) for k in range(40)], "id long, c int, o string")
    for w in (1, 2, 5):
        assert rows(validate.neighbour_agreement(df, "c", "id", "o", w)) == rows(validate.neighbour_agreement_join(df, "c", "id", "o", w))


def test_stale_witnesses_and_surviving_rows(spark):
    proof = spark.createDataFrame([("a", 1, 2), ("b", 3, 4), ("c", 1, 4)], "lhs string, rid_a long, rid_b long")
    dead = spark.createDataFrame([(1,), (2,)], "rid long")
    assert rows(validate.stale_witnesses(proof, dead), "lhs") == [("a", 1, 2), ("c", 1, 4)]
    assert rows(validate.surviving(spark.range(4).withColumnRenamed("id", "rid"), dead)) == [(0,), (3,)]


def test_group_numbers(spark):
    df = spark.createDataFrame([(1, "x"), (1, "y"), (2, None), (2, None)], "a int, b string")
    assert rows(validate.group_numbers(df, ["a", "b"], [["a"], ["a", "b"], []])) == [("", 1), ("a", 2), ("a,b", 3)]


def test_lattice_and_containment(spark):
    up, down = (rows(lattice.lattice_neighbours(spark, 3, d)) for d in ("up", "down"))
    assert len(up) == len(down) == 12 and {(a, b) for a, _, b in up} == {(b, a) for a, _, b in down}
    fds = spark.createDataFrame([("a,b", "c"), ("", "d")], "lhs string, rhs string")
    non = spark.createDataFrame([("a", "c"), ("b", "c"), ("a,b", "d")], "lhs string, rhs string")
    assert rows(lattice.contained(fds, non, 1)) == [("", "d", 0), ("a,b", "c", 2)]


def test_right_sides_without_a_row_are_inverted(spark):
    none = spark.createDataFrame([], "lhs long, rhs int")
    assert rows(lattice.inverted(none, 3), "rhs") == [(0b110, 0), (0b101, 1), (0b011, 2)]
    assert rows(lattice.inverted(none, 3, to_negative=False), "rhs") == [(0, 0), (0, 1), (0, 2)]
    some = spark.createDataFrame([(0b010, 0), (0, 2)], "lhs long, rhs int")  # b -> a, and c is constant
    assert rows(lattice.inverted(some, 3), "rhs") == [(0b100, 0), (0b101, 1)]
    assert rows(lattice.inverted(lattice.inverted(some, 3), 3, to_negative=False), "rhs") == [(0b010, 0), (0, 2)]


def test_touched_columns(spark):
    spec = RelationSpec("r", ("k", "a", "b"))
    row = "struct<k: long, a: string, b: string>"
    net = spark.createDataFrame([((1, "x", None), (1, "y", None)), ((2, "x", "z"), (2, "x", "z"))], f"before {row}, after {row}")
    assert changes.touched_columns(net, spec) == 0b010
    assert changes.touched_columns(net.unionByName(spark.createDataFrame([(None, (3, "x", "z"))], net.schema)), spec) is None
    assert changes.touched_columns(net.where("false"), spec) == 0


def test_reduced_grouping(spark):
    spec = RelationSpec("r", ("k", "n", "s"))
    df = spark.createDataFrame([(1, "a", "p"), (1, "a", "q"), (2, "b", "p")], "k int, n string, s string")
    out = consumers.grouped_by_reduced(df, spec, ["k", "n"], [(0b001, 1)], F.count("*").alias("c"))
    assert rows(out) == [(1, "a", 2), (2, "b", 1)]
    assert "hashpartitioning(k#" in out._jdf.queryExecution().toString().lower()


def test_as_of(spark):
    line = spark.createDataFrame([("a", "b", 0, 2), ("a", "c", 1, 5)], "lhs string, rhs string, valid_from long, valid_to long")
    points = spark.createDataFrame([(0,), (2,), (9,)], "batch_id long")
    assert rows(consumers.fds_as_of_each(line, points)) == [(0, "a", "b"), (2, "a", "c")]


def test_registries_need_no_session():
    """In a new process, where none has been started."""
    import os
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    code = "import __spark_entry__ as e; assert set(e.oracle_sql()) <= set(e.queries())"
    subprocess.run([sys.executable, "-c", code], cwd=root, check=True, timeout=60)
