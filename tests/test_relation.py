import pytest
from depkeeper import consumers, metrics, queries
from depkeeper.covers import bits
from depkeeper.engines import LocalEngine
from depkeeper.maintain import bootstrap
from depkeeper.operators import validate
from depkeeper.relation import RelationSpec, build_dictionary, cluster_rows, clusters, decode, encode, intersect_clusters, mark_unique, with_rids
from depkeeper.sources import changes
from pyspark.sql import functions as F
from test_covers import fds
from test_maintain import PEOPLE, SPEC


@pytest.fixture(scope="module")
def people(spark):
    rows = with_rids(spark.createDataFrame([(k, *v) for k, v in PEOPLE.items()], "k long, f string, l string, z long, c string"), ["k"], 1)
    d = build_dictionary(rows, SPEC).cache()
    return rows, d, encode(rows, d, SPEC).cache()


def sets(df):
    out = {}
    for r in df.collect():
        out.setdefault(r.cluster, set()).add(r.rid)
    return sorted(map(sorted, out.values()))


def test_codes_and_unique_values(people):
    rows, d, enc = people
    assert {(r.rid, r.f, r.l, r.z, r.c) for r in decode(enc, d, SPEC).collect()} == {(k, *map(str, v)) for k, v in PEOPLE.items()}
    unique = {r.rid: [x == -1 for x in r[1:]] for r in mark_unique(enc, d, SPEC).collect()}
    assert unique == {1: [False] * 4, 2: [False, True, False, False], 3: [False, False, True, False], 4: [True, True, True, False]}


def test_clusters_and_their_intersection(people):
    _, _, enc = people
    assert sets(cluster_rows(enc, 0b0001, 4)) == [[1, 2, 3], [4]]
    assert sets(cluster_rows(enc, 0b0010, 4)) == [[1, 3], [2], [4]]
    assert sets(cluster_rows(enc, 0b0100, 4)) == [[1, 2], [3], [4]]
    assert sets(cluster_rows(enc, 0b1000, 4)) == [[1, 2], [3, 4]]
    both = intersect_clusters(cluster_rows(enc, 0b0001, 4), cluster_rows(enc, 0b1000, 4))
    assert sets(both) == sets(cluster_rows(enc, 0b1001, 4)) == [[1, 2], [3], [4]]
    assert clusters(enc, 1, stripped=True).count() == 1
    assert validate.refines(enc, 0b0100, 3, 4) and not validate.refines(enc, 0b0001, 3, 4)


def test_holds_with_nulls(spark):
    df = spark.createDataFrame([(1, None), (1, None), (None, 2), (None, 3)], "a int, b int")
    assert not validate.holds(df, ["a"], "b") and validate.holds(df, ["b"], "a") and validate.holds(df.where("a = 1"), [], "b")
    assert not validate.holds(df.limit(4).unionByName(spark.createDataFrame([(1, 5)], "a int, b int")), ["a"], "b")


def test_check_level_with_and_without_delta(people):
    _, _, enc = people
    level = {0b0001: 0b1000, 0b0010: 0b0001, 0: 0b1111, 0b0110: 0b1000}
    broken = validate.check_level(enc, level)
    assert set(broken) == {(0b0001, 3), *((0, r) for r in range(4))}
    for (lhs, rhs), (a, b) in broken.items():
        mask = sum((PEOPLE[a][i] == PEOPLE[b][i]) << i for i in range(4))
        assert mask & lhs == lhs and not mask >> rhs & 1
    assert set(validate.check_level(enc, level, first_new=4)) == {(0, r) for r in range(4)}
    assert set(validate.check_level(enc, level, groups_a_job=1)) == set(broken)


def test_agree_sets_and_neighbours(people):
    _, _, enc = people
    masks = {validate.join_mask(r.mask): r.pairs for r in validate.all_pair_agree_sets(enc, 4).collect()}
    want = {}
    for a in PEOPLE:
        for b in PEOPLE:
            if a < b:
                m = sum((PEOPLE[a][i] == PEOPLE[b][i]) << i for i in range(4))
                want[m] = want.get(m, 0) + 1
    assert masks == want
    near = {validate.join_mask(r.mask) for i in range(4) for r in validate.neighbour_pairs(enc, i, 4, 1).collect()}
    assert near == set(want) - {0}
    partners = {validate.join_mask(r.mask) for r in validate.partner_pairs(enc, 4, 3).collect()}
    assert partners <= set(want)


def test_agree_sets_are_counted_without_pairs(people, spark):
    _, _, enc = people
    want = {validate.join_mask(r.mask): r.pairs for r in validate.all_pair_agree_sets(enc, 4).collect()}
    assert validate.counted_agree_sets(enc, 4) == want
    many = spark.range(validate.PAIR_ROWS + 5).select(F.col("id").alias("rid"), F.col("id").alias("c0"), (F.col("id") % 2).alias("c1"), F.lit(7).alias("c2"))
    n = validate.PAIR_ROWS + 5
    same = (n // 2) * (n // 2 - 1) // 2 + (n - n // 2) * (n - n // 2 - 1) // 2
    assert validate.counted_agree_sets(many, 3) == {0b110: same, 0b100: n * (n - 1) // 2 - same}
    assert validate.counted_agree_sets(many.limit(0), 3) == {}


def test_customers_beyond_the_quadratic_bound(spark, tmp_path):
    rows = [(k, f"n{k // 2}", k % 5, float(k % 7), "s") for k in range(validate.PAIR_ROWS + 1)]
    spark.createDataFrame(rows, "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string").write.parquet(str(tmp_path / "customer.parquet"))
    found, want = ({tuple(r) for r in queries.queries()[q](spark, str(tmp_path)).collect()} for q in ("minimal_fds_induction", "minimal_fds_customer"))
    assert found == want and ("", "c_mktsegment", 0) in found


def test_wide_masks(spark):
    df = spark.range(3).select(F.col("id").alias("rid"), *(F.lit(1).alias(f"c{i}") for i in range(69)), (F.col("id") % 2).alias("c69"))
    masks = {validate.join_mask(r.mask) for r in validate.all_pair_agree_sets(df, 70).collect()}
    assert masks == {(1 << 69) - 1, (1 << 70) - 1}


def test_changes(spark):
    row = "struct<k:long,v:string>"
    rows = [(0, "I", 1, None, (1, "a")), (1, "U", 1, (1, "a"), (1, "b")), (2, "I", 2, None, (2, "x")), (3, "D", 2, (2, "x"), None), (4, "U", 3, (3, "p"), (3, "q")), (5, "U", 3, (3, "q"), (3, "p")), (6, "D", 4, (4, "z"), None)]
    df = spark.createDataFrame(rows, f"seq long, op string, key long, before {row}, after {row}")
    net = {r.key: (r.before and r.before.v, r.after and r.after.v) for r in changes.collapse(df).collect()}
    assert net == {1: (None, "b"), 4: ("z", None)}
    assert sorted((r.op, r.row.v) for r in changes.split_updates(df.where("seq = 1").select("key", "before", "after")).collect()) == [("D", "a"), ("I", "b")]
    assert [r.batch_id for r in changes.batch_by_ratio(df, 10, 0.25).orderBy("seq").collect()] == [0, 0, 0, 1, 1, 1, 2]
    old, new = spark.createDataFrame([(1, "a"), (2, None), (3, "c")], "k long, v string"), spark.createDataFrame([(1, "a"), (2, "b"), (4, None)], "k long, v string")
    assert sorted((r.key, r.op) for r in changes.snapshot_diff(old, new, "k").collect()) == [(2, "U"), (3, "D"), (4, "I")]


def test_closed_form_is_the_replay(spark):
    spec = RelationSpec("r", ("a", "b", "c"))
    rows = [(i, i % 5, f"v{i % 3}") for i in range(60)]
    history = changes.DonorHistory(spec, 30, 200, 100, 50)
    now = dict(enumerate(rows[:30]))
    for ins, keys, gone in history.batches(rows, 13):
        for k in gone:
            del now[k]
        now |= dict(zip(keys, ins, strict=True))
    numbered = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "i long, a long, b long, c string")
    assert {r.i: tuple(r)[1:] for r in history.state(numbered).collect()} == now


def test_consumers(spark):
    final = fds("z>f z>c f>c fl>z lc>f lc>z")
    assert consumers.closure(0b0100, final) == 0b1101
    keys = {frozenset(bits(k)) for k in consumers.candidate_keys(4, final)}
    assert keys == {frozenset({1, 0}), frozenset({1, 2}), frozenset({1, 3})}
    assert consumers.groupby_reduced(SPEC, ["z", "f", "c"], final) == ["z"]
    assert (["z"], ["f", "c"]) in consumers.bcnf_hint(SPEC, final)


def test_measures_and_timeline(spark):
    keeper = bootstrap(SPEC, LocalEngine(SPEC, list(PEOPLE.values()), list(PEOPLE)))
    keeper.apply_batch([("Marie", "Scott", 14467, "Potsdam")], [], keys=[5])
    keeper.apply_batch([], [5])
    keeper.apply_batch([], [3])
    log = metrics.batch_log(spark, keeper)
    s = metrics.summarise(log).first()
    assert s.changes_per_s > 0 and s.p99_ms >= s.p90_ms
    line = consumers.fd_timeline(metrics.fd_changes(spark, keeper), keeper.batch_id)
    assert all(r.valid_to > r.valid_from and r.lifetime == r.valid_to - r.valid_from for r in line.collect())
    assert metrics.ablation_matrix(log, "validations").count() == 1 and metrics.mean_by_batch_size(log).count() >= 1


def test_fd_error(spark):
    df = spark.createDataFrame([(1, "a"), (1, "a"), (1, "b"), (2, "c")], "x int, y string")
    assert tuple(validate.fd_error(df, ["x"], "y").first()) == (4, 1)
    assert [tuple(r) for r in validate.violating_groups(df, ["x"], "y").collect()] == [(1, 2, 3)]


def test_lattice(spark):
    df = spark.createDataFrame(list(PEOPLE.values()), "f string, l string, z long, c string")
    report = {(r.lhs.replace(",", ""), r.rhs): r.status for r in validate.lattice_report(df, list("flzc")).collect()}
    assert len(report) == 16 * 4
    assert {f"{a}>{b}" for (a, b), s in report.items() if s == "minimal"} == {"l>f", "z>f", "z>c", "fc>z", "lc>z"}
    assert {f"{a}>{b}" for (a, b), s in report.items() if s == "maximal non-dependency"} == {"fzc>l", "fl>z", "fl>c", "c>f", "c>z"}


def test_views_and_restart(spark, tmp_path):
    from depkeeper.maintain import Maintainer, load_fds

    keeper = bootstrap(SPEC, LocalEngine(SPEC, list(PEOPLE.values()), list(PEOPLE)))
    keeper.apply_batch([("Marie", "Scott", 14467, "Potsdam")], [], keys=[5])
    keeper.register_views(spark)
    assert spark.sql("SELECT count(*) FROM positive_cover").first()[0] == len(keeper.covers.pos)
    assert spark.sql("SELECT count(*) FROM negative_cover").first()[0] == len(keeper.covers.neg)
    keeper.save(spark, str(tmp_path))
    again = Maintainer(SPEC, keeper.engine, load_fds(spark, str(tmp_path), SPEC))
    assert set(again.covers.pos) == set(keeper.covers.pos) and set(again.covers.neg) == set(keeper.covers.neg)
