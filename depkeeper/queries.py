"""The registered queries of the dependency methods, with oracle SQL."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import consumers, experiments, metrics, oracle, relation
from .covers import Covers, bits
from .engines import local_engine
from .spark_engine import SparkEngine
from .maintain import Options, ablation_grid, bootstrap, discover_hybrid, discover_induction, discover_levelwise
from .operators import validate
from .relation import RelationSpec
from .sources import changes
from .workloads import EMPTY, WORKLOADS, table

Query = Callable[[SparkSession, str], DataFrame]

#: Columns of every table.
COLUMNS = {
    "region": "r_regionkey r_name",
    "nation": "n_nationkey n_name n_regionkey",
    "customer": "c_custkey c_name c_nationkey c_acctbal c_mktsegment",
    "supplier": "s_suppkey s_name s_nationkey s_acctbal",
    "part": "p_partkey p_name p_brand p_type p_size p_retailprice",
    "orders": "o_orderkey o_custkey o_orderstatus o_totalprice o_orderdate o_orderpriority",
    "events": "event_id ts user_id event_type value props",
    "documents": "doc_id text lang source n_chars",
    "labels": "doc_id quality toxic",
    "conversations": "conv_id turn role text",
    "pages": "page_id url html",
    "benchmark": "item_id text",
    "embeddings": "vec_id embedding label",
    "lineitem": "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate",
}


def spec_of(name: str) -> RelationSpec:
    return RelationSpec(name, tuple(COLUMNS[name].split()))


def _engine(spark: SparkSession, sf_dir: str, name: str) -> tuple[RelationSpec, SparkEngine]:
    spec = spec_of(name)
    return spec, SparkEngine(spark, spec, table(spark, sf_dir, name), indexed=False)


def _sql(name: str) -> str:
    return f"SELECT {', '.join(COLUMNS[name].split())} FROM {name}"


def minimal_fds(name: str, how: Callable, spark: SparkSession, sf_dir: str) -> DataFrame:
    spec, engine = _engine(spark, sf_dir, name)
    return relation.fds_frame(spark, spec, how(spec, engine).pos)


def maximal_non_fds(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """By inverting the positive cover."""
    spec, engine = _engine(spark, sf_dir, name)
    return relation.fds_frame(spark, spec, Covers(spec.m, discover_hybrid(spec, engine).pos).neg)


def minimal_fds_nested_loop(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The quadratic baseline: all pairs of a tiny table."""
    spec, engine = _engine(spark, sf_dir, "nation")
    masks = [validate.join_mask(r.mask) for r in validate.all_pair_agree_sets(engine.rows, spec.m).collect()]
    return relation.fds_frame(spark, spec, discover_induction(spec, masks))


def minimal_fds_induction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From the agree sets of all pairs, counted from groups: pairs that share a value of few values are too many to be made."""
    spec, engine = _engine(spark, sf_dir, "customer")
    return relation.fds_frame(spark, spec, discover_induction(spec, validate.counted_agree_sets(engine.rows, spec.m)))


def minimal_fds_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From the numbers of groups of all sets of columns, in one CUBE."""
    spec = spec_of("part")
    df = relation.canonicalise(table(spark, sf_dir, "part"), spec)
    m = spec.m
    sizes = {(1 << m) - 1 & ~int(f"{r.g:0{m}b}"[::-1], 2): r.n for r in df.cube(*spec.columns).agg(F.grouping_id().alias("g")).groupBy("g").agg(F.count("*").alias("n")).collect()}
    valid = {(x, r) for x, n in sizes.items() for r in range(m) if not x >> r & 1 and sizes[x | 1 << r] == n}
    return relation.fds_frame(spark, spec, [(x, r) for x, r in valid if not any((x ^ 1 << i, r) in valid for i in bits(x))])


def dictionary_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of each column's dictionary: values, values that occur once, and whether codes run from 0 without gaps."""
    spec = spec_of("customer")
    d = relation.build_dictionary(table(spark, sf_dir, "customer"), spec)
    name = F.element_at(F.array(*map(F.lit, spec.columns)), F.col("attr") + 1)
    return d.groupBy(name.alias("attr")).agg(F.count("*").alias("n_values"), F.count(F.when(F.col("size") == 1, 1)).alias("n_unique"), F.max("size").alias("largest"), (F.max("code") + 1).alias("codes_to"))


def encoded_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of nation, encoded and decoded."""
    spec = spec_of("nation")
    rows = relation.with_rids(table(spark, sf_dir, "nation"), ["n_nationkey"])
    d = relation.build_dictionary(rows, spec)
    return relation.decode(relation.encode(rows, d, spec), d, spec).select("rid", *spec.columns)


def pli_clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes of the clusters of customer's columns, unique values left out."""
    spec, engine = _engine(spark, sf_dir, "customer")
    out = [relation.clusters(engine.rows, i, stripped=True).groupBy("size").agg(F.count("*").alias("n")).select(F.lit(c).alias("attr"), "size", "n") for i, c in enumerate(spec.columns)]
    return out[0].unionByName(out[1]).unionByName(out[2]).unionByName(out[3]).unionByName(out[4])


def pli_intersection(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cluster sizes of (nation, segment) from the clusters of each."""
    spec, engine = _engine(spark, sf_dir, "customer")
    a, b = (relation.cluster_rows(engine.rows, spec.mask(c), spec.m) for c in ("c_nationkey", "c_mktsegment"))
    sizes = relation.intersect_clusters(a, b).groupBy("cluster").agg(F.count("*").alias("size"))
    return sizes.groupBy("size").agg(F.count("*").alias("n"))


def refinement_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which single columns of nation determine which, by numbers of clusters."""
    spec, engine = _engine(spark, sf_dir, "nation")
    rows = [(spec.columns[a], spec.columns[b], validate.refines(engine.rows, 1 << a, b, spec.m)) for a in range(spec.m) for b in range(spec.m) if a != b]
    return spark.createDataFrame(rows, "lhs string, rhs string, valid boolean")


def check_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All dependencies of orders with two columns on the left, and whether they hold."""
    spec, engine = _engine(spark, sf_dir, "orders")
    level = {1 << a | 1 << b: (1 << spec.m) - 1 & ~(1 << a) & ~(1 << b) for a in range(spec.m) for b in range(a)}
    broken = engine.check(level)
    rows = [(",".join(spec.names(x)), spec.columns[r], (x, r) not in broken) for x, mask in level.items() for r in bits(mask)]
    return spark.createDataFrame(rows, "lhs string, rhs string, valid boolean")


def violating_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers' segments that are not determined by nation: groups with their values and rows."""
    return validate.violating_groups(table(spark, sf_dir, "customer"), ["c_nationkey"], "c_mktsegment")


def fd_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "orders")
    out = None
    for lhs, rhs in (("o_custkey", "o_orderstatus"), ("o_orderpriority", "o_orderstatus"), ("o_orderkey", "o_custkey")):
        e = validate.fd_error(df, [lhs], rhs).select(F.lit(lhs).alias("lhs"), F.lit(rhs).alias("rhs"), "n_rows", "to_drop")
        out = e if out is None else out.unionByName(e)
    return out


def all_pair_agree_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Agree sets of all pairs of nations, as names, with their number."""
    spec, engine = _engine(spark, sf_dir, "nation")
    sets = validate.all_pair_agree_sets(engine.rows, spec.m)
    names = F.concat_ws(",", *(F.when(F.col("mask")[0].bitwiseAND(F.lit(1 << i).cast("long")) > 0, F.lit(c)) for i, c in enumerate(spec.columns)))
    return sets.select(names.alias("agree"), F.col("pairs").alias("n_pairs"))


def column_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relation.column_profile(table(spark, sf_dir, "orders"), spec_of("orders"))


def candidate_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of nation, from its minimal dependencies."""
    spec, engine = _engine(spark, sf_dir, "nation")
    keys = consumers.candidate_keys(spec.m, discover_hybrid(spec, engine).pos)
    return spark.createDataFrame([(",".join(spec.names(k)),) for k in keys], "candidate_key string")


def _versions(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    c = table(spark, sf_dir, "customer")
    new = c.where("c_custkey % 11 <> 3").withColumn("c_mktsegment", F.when(F.col("c_custkey") % 7 == 0, F.lit("CHANGED")).otherwise(F.col("c_mktsegment")))
    return c.where("c_custkey % 13 <> 5"), new


def snapshot_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Changes between two versions of customer."""
    old, new = _versions(spark, sf_dir)
    return changes.snapshot_diff(old, new, "c_custkey").select(F.col("key").alias("c_custkey"), "op", F.col("before.c_mktsegment").alias("was"), F.col("after.c_mktsegment").alias("now"))


def _event_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events read as changes of their users' last value: a user's first is an insert, the others update, every tenth event deletes."""
    e = table(spark, sf_dir, "events")
    w = W.partitionBy("user_id").orderBy("event_id")
    gone = F.col("event_id") % 10 == 0
    was_gone = F.lag(gone).over(w)
    row = F.struct("user_id", "event_type")
    prior = F.when(~F.coalesce(was_gone, F.lit(True)), F.struct(F.col("user_id"), F.lag("event_type").over(w).alias("event_type")))
    op = F.when(gone, "D").when(prior.isNull(), "I").otherwise("U")
    return e.select(F.col("event_id").alias("seq"), op.alias("op"), F.col("user_id").alias("key"), prior.alias("before"), F.when(~gone, row).alias("after"), "ts")


def collapse_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Net effect for each user in batches of 500 changes."""
    net = changes.collapse(changes.batch_by_count(_event_changes(spark, sf_dir), 500), "batch_id")
    return net.select("batch_id", F.col("key").alias("user_id"), F.col("before.event_type").alias("was"), F.col("after.event_type").alias("now"))


def assign_batches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Changes by batch of 300 and kind."""
    return changes.batch_by_count(_event_changes(spark, sf_dir), 300).groupBy("batch_id", "op").agg(F.count("*").alias("n_changes"))


def window_batches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Changes by tumbling day."""
    e = table(spark, sf_dir, "events")
    return changes.batch_by_window(e, "1 day").groupBy(F.date_format("batch.start", "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("n_changes"))


def geo_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups along region and nation: as many on (region, nation) as on nation says that nation determines region."""
    n = table(spark, sf_dir, "nation")
    sizes = n.rollup("n_regionkey", "n_name").agg(F.count("*").alias("n_rows"), F.grouping_id().cast("long").alias("level"))
    return sizes.select(F.coalesce("n_regionkey", F.lit(-1)).alias("n_regionkey"), F.coalesce("n_name", F.lit("all")).alias("n_name"), "n_rows", "level")


def calendar_fds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dependencies among an order's date and its parts."""
    o = table(spark, sf_dir, "orders").select(F.col("o_orderdate").alias("d"), F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.quarter("o_orderdate").alias("q"), F.dayofmonth("o_orderdate").alias("dd"))
    spec = RelationSpec("calendar", ("d", "y", "m", "q", "dd"))
    return relation.fds_frame(spark, spec, discover_hybrid(spec, SparkEngine(spark, spec, o)).pos)


_NESTED = "SELECT event_id, {'t': ts, 'k': event_type} AS at_kind, [user_id, NULL] AS who, CASE WHEN value > 50 THEN [{'v': value}] END AS amounts, {'a': [event_type, NULL], 'b': NULL} AS kind FROM events"


def nested_fds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dependencies among structs, arrays and arrays of structs, with timestamps, nulls inside and null arrays."""
    e = table(spark, sf_dir, "events")
    df = e.select(
        "event_id", F.struct(F.col("ts").alias("t"), F.col("event_type").alias("k")).alias("at_kind"), F.array("user_id", F.lit(None).cast("long")).alias("who"),
        F.when(F.col("value") > 50, F.array(F.struct(F.col("value").alias("v")))).alias("amounts"), F.struct(F.array("event_type", F.lit(None).cast("string")).alias("a"), F.lit(None).cast("int").alias("b")).alias("kind"),
    )
    spec = RelationSpec("nested", tuple(df.columns))
    return relation.fds_frame(spark, spec, discover_hybrid(spec, SparkEngine(spark, spec, df)).pos)


def level_shares(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What share of each level failed or became valid, over a history."""
    return metrics.level_shares(spark, _maintained("W2s", spark, sf_dir))


def search_shares(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What share of the pairs of each round of the violation search broke a dependency."""
    return metrics.search_shares(spark, _maintained("W2s", spark, sf_dir))


def check_one(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Single candidates of orders, each up to its first violation."""
    spec, engine = _engine(spark, sf_dir, "orders")
    asked = [(a, b) for a in range(spec.m) for b in range(spec.m) if a != b]
    return spark.createDataFrame([(spec.columns[a], spec.columns[b], engine.check_one(1 << a, b) is None and validate.check_one(engine.rows, 1 << a, b) is None) for a, b in asked], "lhs string, rhs string, valid boolean")


def look_up(method: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers by row id, from a hash table of ids or by merging in order."""
    rows = relation.with_rids(table(spark, sf_dir, "customer"), ["c_custkey"])
    return validate.look_up(rows, rows.where("rid % 7 = 3"), method).select("rid", "c_custkey", "c_name")


def touched_clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many clusters of each column of customer the last 100 rows touch."""
    spec = spec_of("customer")
    rows = relation.with_rids(table(spark, sf_dir, "customer"), ["c_custkey"])
    rows = relation.encode(rows, relation.build_dictionary(rows, spec), spec)
    first = rows.agg(F.max("rid")).first()[0] - 99
    out = None
    for i, c in enumerate(spec.columns):
        t = validate.touched_clusters(rows, i, first).agg(F.count("*").alias("n_touched")).select(F.lit(c).alias("attr"), "n_touched")
        out = t if out is None else out.unionByName(t)
    return out


def history_state(workload: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    history, rows = WORKLOADS[workload].load(spark, sf_dir)
    return history.state(rows).drop("i")


def _maintained(workload: str, spark: SparkSession, sf_dir: str, parts: int | None = None, size: int = 100, options: Options | None = None, on_spark: bool = False):
    """A maintainer after a whole history, in batches of ``size`` changes or in so many parts."""
    replay = experiments.Replay(spark, sf_dir, workload, on_spark)
    return replay.run(-(-replay.history.ops // parts) if parts else size, options)[0]


def maintained_fds(workload: str, size: int, spark: SparkSession, sf_dir: str) -> DataFrame:
    keeper = _maintained(workload, spark, sf_dir, size=size)
    return relation.fds_frame(spark, keeper.spec, keeper.covers.pos)


def maintained_non_fds(workload: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    keeper = _maintained(workload, spark, sf_dir, size=250)
    return relation.fds_frame(spark, keeper.spec, keeper.covers.neg)


def maintained_on_spark(workload: str, size: int, spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same, with the relation in distributed tables and a log."""
    keeper = _maintained(workload, spark, sf_dir, size=size, on_spark=True)
    return relation.fds_frame(spark, keeper.spec, keeper.covers.pos)


def fd_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a whole history changes."""
    keeper = _maintained("W1s", spark, sf_dir)
    return consumers.fd_delta(relation.fds_frame(spark, keeper.spec, keeper.initial), relation.fds_frame(spark, keeper.spec, keeper.covers.pos))


def fd_timeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    """When each dependency of events held, in quarters of the history."""
    keeper = _maintained("W6s", spark, sf_dir, parts=4)
    return consumers.fd_timeline(metrics.fd_changes(spark, keeper, initial=True), keeper.batch_id)


def ablation_counters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Work of each combination of strategies on the same history: counts, not times."""
    out = None
    for name, options in ablation_grid().items():
        log = metrics.batch_log(spark, _maintained("W2s", spark, sf_dir, size=500, options=options), name)
        log = log.groupBy("config").agg(*(F.sum(c).alias(c) for c in ("validations", "skipped", "rows_examined", "pairs_compared")))
        out = log if out is None else out.unionByName(log)
    return out


def ablation_fds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each combination of strategies ends with."""
    grid, replay, out = ablation_grid(), experiments.Replay(spark, sf_dir, "W1s"), None
    for name, (_, _, found) in zip(grid, experiments.ends(replay, 100, list(grid.values())), strict=True):
        fds = relation.fds_frame(spark, replay.history.spec, found).withColumn("config", F.lit(name))
        out = fds if out is None else out.unionByName(fds)
    return out


def history_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    history, _ = WORKLOADS["W2s"].load(spark, sf_dir)
    return metrics.profile_history(history.ops_frame(spark)).select("op", "n")


_HIERARCHY = "SELECT o_custkey, o_orderstatus, o_orderdate, o_orderpriority, c_nationkey, c_mktsegment, n_name, r_name FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def hierarchy_fds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of orders with their customers' geography, where nation determines region."""
    from .workloads import geo

    cols = "o_custkey o_orderstatus o_orderdate o_orderpriority c_nationkey c_mktsegment n_name r_name".split()
    df = geo(table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")), spark, sf_dir, "c_nationkey")
    spec = RelationSpec("hierarchy", tuple(cols))
    return relation.fds_frame(spark, spec, discover_hybrid(spec, SparkEngine(spark, spec, df)).pos)


_SUPPLIER = "SELECT * FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
_CUSTOMER = "SELECT * FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
_ORDERS = "SELECT * FROM orders JOIN customer ON o_custkey = c_custkey"
_GEO = {
    "W1s": (_SUPPLIER, "s_suppkey s_name s_nationkey s_acctbal n_name n_regionkey r_name".split(), "s_suppkey"),
    "W2s": (_CUSTOMER, "c_custkey c_name c_nationkey c_acctbal c_mktsegment n_name n_regionkey r_name".split(), "c_custkey"),
    "W4s": (_ORDERS, [*COLUMNS["orders"].split(), "c_mktsegment"], "o_orderkey"),
    "W6s": ("SELECT * FROM events", COLUMNS["events"].split(), "event_id"),
}


def _history_args(w: str) -> tuple:
    x = WORKLOADS[w]
    return (*_GEO[w], x.n0, x.p_ins, x.p_del)


_EVENT_CHANGES = """e AS (SELECT *, event_id % 10 = 0 AS gone, lag(event_id % 10 = 0) OVER w AS was_gone, lag(event_type) OVER w AS prior FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)),
c AS (SELECT event_id AS seq, user_id AS key, CASE WHEN NOT coalesce(was_gone, true) THEN prior END AS before_type, NOT coalesce(was_gone, true) AS had, NOT gone AS has, event_type,
  CASE WHEN gone THEN 'D' WHEN coalesce(was_gone, true) THEN 'I' ELSE 'U' END AS op FROM e)"""


def _registry() -> tuple[dict[str, Query], dict[str, str]]:
    q: dict[str, Query] = {}
    s: dict[str, str] = {}

    def add(name: str, f: Query, sql: str | None = None) -> None:
        q[name] = f
        if sql:
            s[name] = sql

    for t in COLUMNS:
        add(f"minimal_fds_{t}", partial(minimal_fds, t, discover_hybrid), oracle.minimal_fds(_sql(t), COLUMNS[t].split()))
    for t in ("nation", "customer", "supplier", "part", "orders", "events", "documents", "labels", "conversations"):
        add(f"maximal_non_fds_{t}", partial(maximal_non_fds, t), oracle.maximal_non_fds(_sql(t), COLUMNS[t].split()))
    for t in ("customer", "orders"):
        add(f"minimal_fds_levelwise_{t}", partial(minimal_fds, t, discover_levelwise), s[f"minimal_fds_{t}"])
    add("minimal_fds_nested_loop", minimal_fds_nested_loop, s["minimal_fds_nation"])
    add("minimal_fds_induction", minimal_fds_induction, s["minimal_fds_customer"])
    add("minimal_fds_cube", minimal_fds_cube, s["minimal_fds_part"])
    add("hierarchy_fds", hierarchy_fds, oracle.minimal_fds(_HIERARCHY, "o_custkey o_orderstatus o_orderdate o_orderpriority c_nationkey c_mktsegment n_name r_name".split()))
    add("calendar_fds", calendar_fds, oracle.minimal_fds("SELECT o_orderdate AS d, year(o_orderdate) AS y, month(o_orderdate) AS m, quarter(o_orderdate) AS q, day(o_orderdate) AS dd FROM orders", ["d", "y", "m", "q", "dd"]))
    cust = COLUMNS["customer"].split()
    add("dictionary_stats", dictionary_stats, " UNION ALL ".join(f"SELECT '{c}' AS attr, count(*) AS n_values, count(*) FILTER (n = 1) AS n_unique, max(n) AS largest, count(*) AS codes_to FROM (SELECT count(*) AS n FROM customer GROUP BY {c})" for c in cust))
    add("encoded_round_trip", encoded_round_trip, "SELECT row_number() OVER (ORDER BY n_nationkey) - 1 AS rid, CAST(n_nationkey AS VARCHAR) AS n_nationkey, n_name, CAST(n_regionkey AS VARCHAR) AS n_regionkey FROM nation")
    add("pli_clusters", pli_clusters, " UNION ALL ".join(f"SELECT '{c}' AS attr, size, count(*) AS n FROM (SELECT count(*) AS size FROM customer GROUP BY {c}) WHERE size > 1 GROUP BY size" for c in cust))
    add("pli_intersection", pli_intersection, "SELECT size, count(*) AS n FROM (SELECT count(*) AS size FROM customer GROUP BY c_nationkey, c_mktsegment) GROUP BY size")
    one = "SELECT '{a}' AS lhs, '{b}' AS rhs, (SELECT max(n) FROM (SELECT count(DISTINCT {b}) AS n FROM nation GROUP BY {a})) = 1 AS valid"
    nat = COLUMNS["nation"].split()
    add("refinement_check", refinement_check, " UNION ALL ".join(one.format(a=a, b=b) for a in nat for b in nat if a != b))
    ords = COLUMNS["orders"].split()
    two = "SELECT '{a},{b}' AS lhs, '{c}' AS rhs, (SELECT max(n) FROM (SELECT count(DISTINCT {c}) AS n FROM orders GROUP BY {a}, {b})) = 1 AS valid"
    add("check_level", check_level, " UNION ALL ".join(two.format(a=a, b=b, c=c) for i, a in enumerate(ords) for b in ords[i + 1 :] for c in ords if c not in (a, b)))
    add("violating_groups", violating_groups, "SELECT c_nationkey, count(DISTINCT c_mktsegment) AS n_values, count(*) AS n_rows FROM customer GROUP BY 1 HAVING count(DISTINCT c_mktsegment) > 1")
    err = "SELECT '{a}' AS lhs, '{b}' AS rhs, CAST(sum(s) AS BIGINT) AS n_rows, CAST(sum(s - x) AS BIGINT) AS to_drop FROM (SELECT sum(n) AS s, max(n) AS x FROM (SELECT {a}, count(*) AS n FROM orders GROUP BY {a}, {b}) GROUP BY {a})"
    add("fd_error", fd_error, " UNION ALL ".join(err.format(a=a, b=b) for a, b in (("o_custkey", "o_orderstatus"), ("o_orderpriority", "o_orderstatus"), ("o_orderkey", "o_custkey"))))
    add("all_pair_agree_sets", all_pair_agree_sets, f"SELECT concat_ws(',', {', '.join(f'CASE WHEN a.{c} = b.{c} THEN {chr(39)}{c}{chr(39)} END' for c in nat)}) AS agree, count(*) AS n_pairs FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey GROUP BY 1")
    add("column_profile", column_profile, " UNION ALL ".join(f"SELECT '{c}' AS attr, CAST(sum(n) AS BIGINT) AS n, count(*) AS distinct_values, CAST(coalesce(sum(n) FILTER ({c} IS NULL), 0) AS BIGINT) AS nulls, max(n) AS max_cluster FROM (SELECT {c}, count(*) AS n FROM orders GROUP BY {c})" for c in ords))
    add("candidate_keys", candidate_keys, " UNION ALL ".join(f"SELECT '{c}' AS candidate_key FROM nation HAVING count(*) = count(DISTINCT {c})" for c in nat))
    add("snapshot_diff", snapshot_diff, """WITH o AS (SELECT * FROM customer WHERE c_custkey % 13 <> 5), n AS (SELECT c_custkey, CASE WHEN c_custkey % 7 = 0 THEN 'CHANGED' ELSE c_mktsegment END AS c_mktsegment FROM customer WHERE c_custkey % 11 <> 3)
SELECT coalesce(o.c_custkey, n.c_custkey) AS c_custkey, CASE WHEN o.c_custkey IS NULL THEN 'I' WHEN n.c_custkey IS NULL THEN 'D' ELSE 'U' END AS op, o.c_mktsegment AS was, n.c_mktsegment AS now
FROM o FULL JOIN n ON o.c_custkey = n.c_custkey WHERE o.c_mktsegment IS DISTINCT FROM n.c_mktsegment OR o.c_custkey IS NULL OR n.c_custkey IS NULL""")
    add("assign_batches", assign_batches, f"WITH {_EVENT_CHANGES} SELECT seq // 300 AS batch_id, op, count(*) AS n_changes FROM c GROUP BY 1, 2")
    add("collapse_changes", collapse_changes, f"""WITH {_EVENT_CHANGES}, f AS (SELECT seq // 500 AS batch_id, key AS user_id, arg_min(had, seq) AS had, arg_min(coalesce(before_type, ''), seq) AS was, arg_max(has, seq) AS has, arg_max(event_type, seq) AS now FROM c GROUP BY 1, 2)
SELECT batch_id, user_id, CASE WHEN had THEN was END AS was, CASE WHEN has THEN now END AS now FROM f WHERE (CASE WHEN had THEN was END) IS DISTINCT FROM (CASE WHEN has THEN now END)""")
    add("window_batches", window_batches, "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) AS n_changes FROM events GROUP BY 1")
    add("nested_fds", nested_fds, oracle.minimal_fds(_NESTED, ["event_id", "at_kind", "who", "amounts", "kind"]))
    add("level_shares", level_shares)
    add("search_shares", search_shares)
    one_of = "SELECT '{a}' AS lhs, '{b}' AS rhs, (SELECT max(n) FROM (SELECT count(DISTINCT {b}) AS n FROM orders GROUP BY {a})) = 1 AS valid"
    add("check_one", check_one, " UNION ALL ".join(one_of.format(a=a, b=b) for a in ords for b in ords if a != b))
    for method in ("hash", "sorted"):
        add(f"look_up_{method}", partial(look_up, method), "SELECT rid, c_custkey, c_name FROM (SELECT row_number() OVER (ORDER BY c_custkey) - 1 AS rid, * FROM customer) WHERE rid % 7 = 3")
    profile = """SELECT '{w}' AS workload, CAST({m} AS INTEGER) AS n_columns, n0 AS n_rows, ops AS n_changes, (SELECT count(*) FROM ({first})) AS fds_first, (SELECT count(*) FROM ({last})) AS fds_last,
  ops * {i} // 1000 AS inserts, ops * {d} // 1000 AS deletes, ops * {u} // 1000 AS updates FROM (SELECT n0, 1000 * ((n - n0 + {i} - 1) // {i}) AS ops FROM (SELECT n, greatest(1, n * {share} // 1000) AS n0 FROM (SELECT count(*) AS n FROM ({rel}))))"""
    add("dataset_profiles", experiments.dataset_profiles, " UNION ALL ".join(profile.format(w=w, m=len(_GEO[w][1]), first=oracle.fds_before_history(*_history_args(w)), last=oracle.fds_after_history(*_history_args(w)), rel=_GEO[w][0], share=x.n0, i=x.p_ins, d=x.p_del, u=1000 - x.p_ins - x.p_del) for w, x in ((w, WORKLOADS[w]) for w in ("W1s", "W2s", "W4s", "W6s"))))
    add("geo_rollup", geo_rollup, "SELECT coalesce(n_regionkey, -1) AS n_regionkey, coalesce(n_name, 'all') AS n_name, count(*) AS n_rows, GROUPING_ID(n_regionkey, n_name) AS level FROM nation GROUP BY ROLLUP (nation.n_regionkey, nation.n_name)")
    add("touched_clusters", touched_clusters, " UNION ALL ".join(f"SELECT '{c}' AS attr, count(DISTINCT {c}) AS n_touched FROM (SELECT * FROM customer ORDER BY c_custkey DESC LIMIT 100)" for c in cust))
    for w in ("W1s", "W2s", "W4s"):
        add(f"history_state_{w.lower()}", partial(history_state, w), oracle.history_state(*_history_args(w)))
    for w in ("W1s", "W2s", "W4s", "W6s"):
        add(f"maintained_fds_{w.lower()}", partial(maintained_fds, w, 100), oracle.fds_after_history(*_history_args(w)))
        add(f"maintained_on_spark_{w.lower()}", partial(maintained_on_spark, w, 100), s[f"maintained_fds_{w.lower()}"])
    wide = oracle.fds_after_history(*_history_args("W1s"), width=len(_GEO["W1s"][1]) + EMPTY)
    wide += f" UNION ALL SELECT '' AS lhs, 'empty_' || i AS rhs, CAST(0 AS INTEGER) AS arity FROM range({EMPTY}) t(i)"
    add("maintained_fds_wide", partial(maintained_fds, "W1w", 100), wide)
    add("maintained_on_spark_wide", partial(maintained_on_spark, "W1w", 100), wide)
    for w in ("W1s", "W2s"):
        add(f"maintained_non_fds_{w.lower()}", partial(maintained_non_fds, w), oracle.fds_after_history(*_history_args(w), maximal=True))
    before, after = oracle.fds_before_history(*_history_args("W1s")), s["maintained_fds_w1s"]
    add("fd_delta", fd_delta, f"WITH x AS ({before}), y AS ({after}) SELECT *, 'appeared' AS change FROM (SELECT * FROM y EXCEPT ALL SELECT * FROM x) UNION ALL SELECT *, 'vanished' AS change FROM (SELECT * FROM x EXCEPT ALL SELECT * FROM y)")
    add("fd_timeline", fd_timeline, oracle.timeline(*_history_args("W6s"), step="ops // 4"))
    add("ablation_counters", ablation_counters)
    add("ablation_fds", ablation_fds, f"WITH fds AS ({after}) " + " UNION ALL ".join(f"SELECT *, '{name}' AS config FROM fds" for name in ablation_grid()))
    add("flips_by_batch_size", experiments.flips_by_batch_size, " UNION ALL ".join(f"SELECT * FROM ({oracle.signalled(*_history_args('W1s'), step=n)})" for n in (10, 50, 200)))
    add("flips_by_order", experiments.flips_by_order)
    x = WORKLOADS["W2s"]
    add("history_profile", history_profile, f"SELECT CASE WHEN 389 * j % 1000 < {x.p_ins} THEN 'I' WHEN 389 * j % 1000 < {x.p_ins + x.p_del} THEN 'D' ELSE 'U' END AS op, count(*) AS n FROM (SELECT unnest(range(1000 * ((n - n0 + {x.p_ins - 1}) // {x.p_ins}))) AS j FROM (SELECT n, greatest(1, n * {x.n0} // 1000) AS n0 FROM (SELECT count(*) AS n FROM customer))) GROUP BY 1")
    return q, s


def queries() -> dict[str, Query]:
    return _registry()[0]


def oracle_sql() -> dict[str, str]:
    return _registry()[1]
