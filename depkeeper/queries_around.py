"""Registered queries of what surrounds the methods: sources, sinks, clusters, reports, covers as tables, uses."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import consumers, metrics, oracle, relation
from .engines import local_engine
from .spark_engine import SparkEngine
from .experiments import Replay
from .maintain import Options, ablation_grid, bootstrap, discover_hybrid
from .covers import Covers
from .operators import validate
from .plans import lattice
from .queries import COLUMNS, _GEO, _engine, _history_args, _sql, _versions, spec_of
from .queries import oracle_sql as method_sql
from .relation import RelationSpec
from .sources import changes
from .workloads import WORKLOADS, table, wide_star

Query = Callable[[SparkSession, str], DataFrame]


def scan_relation(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = RelationSpec("lines", ("l_orderkey", "l_linenumber", "l_returnflag", "l_linestatus"))
    return relation.load_relation(spark, f"{sf_dir}/lineitem.parquet", spec, "l_quantity > 45")


def canonical_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relation.canonicalise(table(spark, sf_dir, "documents"), RelationSpec("d", ("doc_id", "text", "lang")))


def dictionary_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = spec_of("customer")
    return relation.build_dictionary(table(spark, sf_dir, "customer"), spec).select("attr", "value", "size")


def _encoded(spark: SparkSession, sf_dir: str, name: str, spec: RelationSpec, order: list[str]) -> tuple[DataFrame, DataFrame]:
    """Rows numbered in order and encoded by the dictionary of their values, and that dictionary."""
    rows = relation.with_rids(table(spark, sf_dir, name), order)
    d = relation.build_dictionary(rows, spec)
    return relation.encode(rows, d, spec), d


def encode_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Encoded customers, each code shown as the first row that has it, which does not depend on how values are numbered."""
    spec = spec_of("customer")
    out = rows = _encoded(spark, sf_dir, "customer", spec, ["c_custkey"])[0]
    for i, c in enumerate(spec.columns):
        heads = rows.groupBy(f"c{i}").agg(F.min("rid").alias(c))
        out = out.join(heads, f"c{i}")
    return out.select("rid", *spec.columns)


def unique_values(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many of each column's cells hold a value that occurs once."""
    spec = spec_of("customer")
    rows = relation.with_rids(table(spark, sf_dir, "customer"), ["c_custkey"])
    d = relation.build_dictionary(rows, spec)
    marked = relation.mark_unique(relation.encode(rows, d, spec), d, spec)
    return marked.agg(*(F.count(F.when(F.col(f"c{i}") == -1, 1)).alias(c) for i, c in enumerate(spec.columns)))


def dense_codes(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "customer")
    codes = relation.ordered_codes(c, "c_acctbal")
    return c.join(codes, F.col("c_acctbal").eqNullSafe(F.col("value"))).select("c_custkey", "code")


def pli_arrays(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = relation.cluster_arrays(table(spark, sf_dir, "customer"), "c_nationkey", "c_custkey", 500)
    return a.select("value", "part", F.array_join(F.col("rids").cast("array<string>"), ",").alias("rids"))


def largest_clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relation.largest_clusters(table(spark, sf_dir, "customer"), spec_of("customer"), 20)


def star_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 83-column relation, by region and priority."""
    star, cols, _ = wide_star(spark, sf_dir)
    return star.select(*cols).groupBy("r_name", "o_orderpriority").agg(F.count("*").alias("n_rows"), F.count_distinct("o_custkey").alias("n_customers"), F.sum("e0").alias("e0"), F.max("e41").alias("e41"))


def _nation_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")


def partner_agree_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Different agree sets of the 50 last customers with all that share a value with them."""
    spec = RelationSpec("c", ("c_custkey", "c_nationkey", "c_mktsegment"))
    engine = SparkEngine(spark, spec, _nation_customers(spark, sf_dir))
    sets = validate.agree_sets(validate.partner_pairs(engine.rows, spec.m, engine.n - 50))
    return sets.select(F.concat_ws(",", *(F.when(F.col("mask")[0].bitwiseAND(F.lit(1 << i).cast("long")) > 0, F.lit(c)) for i, c in enumerate(spec.columns))).alias("agree"))


def surviving_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers' ids and names without those whose rows died, decoded."""
    spec = RelationSpec("c", ("c_custkey", "c_name"), "c_custkey")
    rows, d = _encoded(spark, sf_dir, "customer", spec, ["c_custkey"])
    dead = relation.with_rids(table(spark, sf_dir, "customer"), ["c_custkey"]).where("c_custkey % 13 = 5 AND c_custkey < 1000")
    return relation.decode(validate.surviving(rows, dead), d, spec).select("c_custkey", "c_name")


def stale_witnesses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Maximal non-dependencies of nation, whether their pair of proof proves them, and whether it is stale exactly if it loses a row when the nations of regions 0 to 2 go."""
    spec = spec_of("nation")
    n = table(spark, sf_dir, "nation").orderBy("n_nationkey")
    keeper = bootstrap(spec, local_engine(spec, n, "n_nationkey"))
    ids = {rid: key for key, rid in keeper.engine.locate([r.n_nationkey for r in n.select("n_nationkey").collect()]).items()}  # 25 nations
    names = spark.createDataFrame(list(ids.items()), "rid long, key int")
    dead = n.where("n_regionkey < 3").join(names, F.col("n_nationkey") == F.col("key")).select("rid")
    proofs = keeper.tables(spark)["negative_cover"]
    stale = validate.stale_witnesses(proofs.where("rid_a is not null"), dead).select("lhs", "rhs", F.lit(True).alias("listed"))
    rows = lambda x: n.join(names, F.col("n_nationkey") == F.col("key")).select(F.col("rid").alias(f"rid_{x}"), F.struct(*spec.columns).alias(x))
    both = proofs.join(rows("a"), "rid_a").join(rows("b"), "rid_b").join(stale, ["lhs", "rhs"], "left")
    same = lambda c: F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}"))
    agrees = F.forall(F.split("lhs", ","), lambda c: F.coalesce(*(F.when(c == x, same(x)) for x in spec.columns), F.lit(True)))
    differs = F.coalesce(*(F.when(F.col("rhs") == x, ~same(x)) for x in spec.columns))
    loses = (F.col("a.n_regionkey") < 3) | (F.col("b.n_regionkey") < 3)
    return both.select("lhs", "rhs", (agrees & differs).alias("proves"), (loses == F.coalesce("listed", F.lit(False))).alias("judged"))


def group_histograms(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = validate.group_histograms(table(spark, sf_dir, "orders"), ["o_custkey"], "o_orderstatus")
    shown = F.array_join(F.transform(F.map_entries("histogram"), lambda x: F.concat_ws(":", x["key"], x["value"].cast("string"))), ",")
    return h.select("o_custkey", shown.alias("histogram"))


def level_by_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return validate.group_numbers(table(spark, sf_dir, "orders"), _SET_COLUMNS, _SETS)


def lattice_statuses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return validate.lattice_report(table(spark, sf_dir, "customer").select(*COLUMNS["customer"].split()), COLUMNS["customer"].split())


def cover_containment(missing: int, spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each minimal dependency of orders the maximal non-dependencies with all but ``missing`` of its left side: none lack nothing."""
    spec, engine = _engine(spark, sf_dir, "orders")
    covers = discover_hybrid(spec, engine)
    pos, neg = (relation.fds_frame(spark, spec, x) for x in (covers.pos, Covers(spec.m, covers.pos).neg))
    return lattice.contained(pos, neg, missing)


def inverted_cover(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Maximal non-dependencies of part from its minimal dependencies, each right side in a task of its own."""
    spec, engine = _engine(spark, sf_dir, "part")
    neg = lattice.inverted(spark.createDataFrame(list(discover_hybrid(spec, engine).pos), "lhs long, rhs int"), spec.m)
    names = F.concat_ws(",", *(F.when(F.col("lhs").bitwiseAND(F.lit(1 << i).cast("long")) > 0, F.lit(c)) for i, c in enumerate(spec.columns)))
    return neg.select(names.alias("lhs"), F.element_at(F.array(*map(F.lit, spec.columns)), F.col("rhs") + 1).alias("rhs"), F.bit_count("lhs").cast("int").alias("arity"))


def grouped_by_reduced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Balance by customer, name and segment, where the key alone is hashed."""
    spec, engine = _engine(spark, sf_dir, "customer")
    fds = discover_hybrid(spec, engine).pos
    return consumers.grouped_by_reduced(table(spark, sf_dir, "customer"), spec, ["c_custkey", "c_name", "c_mktsegment"], fds, F.count("*").alias("n_rows"))


def split_hints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dependencies of suppliers with their geography whose left side is no key."""
    spec = RelationSpec("w", tuple(_GEO["W1s"][1]))
    df, _, _ = WORKLOADS["W1s"].relation(spark, sf_dir)
    hints = consumers.bcnf_hint(spec, discover_hybrid(spec, SparkEngine(spark, spec, df)).pos)
    return spark.createDataFrame([(",".join(a), b) for a, rest in hints for b in rest], "lhs string, rhs string")


def changes_from_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The difference of two versions of customer, written as JSON and read as changes."""
    old, new = _versions(spark, sf_dir)
    path = relation.shared_path(spark, "changes")
    changes.snapshot_diff(old, new, "c_custkey").withColumn("seq", F.col("key")).write.json(path)
    read = changes.read_changes(spark, path, "json", old.schema)
    return read.select(F.col("key").alias("c_custkey"), "op", F.col("before.c_mktsegment").alias("was"), F.col("after.c_mktsegment").alias("now"))


def split_updates(spark: SparkSession, sf_dir: str) -> DataFrame:
    old, new = _versions(spark, sf_dir)
    parts = changes.split_updates(changes.snapshot_diff(old, new, "c_custkey").drop("op"))
    return parts.select(F.col("key").alias("c_custkey"), "op", F.col("row.c_mktsegment").alias("c_mktsegment"))


def ratio_batches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by batches of a tenth of 1,234 initial rows."""
    e = table(spark, sf_dir, "events").withColumn("seq", F.col("event_id"))
    return changes.batch_by_ratio(e, 1234, 0.1).groupBy("batch_id").agg(F.count("*").alias("n_changes"))


def change_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users' changes in sessions that pauses of six hours part."""
    s = changes.sessions_of_changes(table(spark, sf_dir, "events"), "6 hours", "user_id")
    return s.groupBy("user_id").agg(F.count("*").alias("n_sessions"), F.max("n_changes").alias("longest"))


def sliding_change_rate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Changes in windows of a day that start every 12 hours."""
    e = table(spark, sf_dir, "events")
    return e.groupBy(F.window("ts", "1 day", "12 hours").alias("w"), "event_type").agg(F.count("*").alias("n_changes")).select(F.date_format("w.start", "yyyy-MM-dd HH").alias("start"), "event_type", "n_changes")


def events_with_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Minimal dependencies of events with their hour and the number in their properties."""
    e = table(spark, sf_dir, "events").withColumns({"hour": F.hour("ts").cast("long"), "k": F.from_json("props", "k long")["k"]})
    spec = RelationSpec("events", ("event_id", "user_id", "event_type", "hour", "k", "props"))
    return relation.fds_frame(spark, spec, discover_hybrid(spec, SparkEngine(spark, spec, e)).pos)


def fd_change_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Signalled changes appended to a table by batch, read back and netted over the history."""
    keeper, _ = Replay(spark, sf_dir, "W1s").run(100)
    path = relation.shared_path(spark, "fd_changes")
    metrics.fd_changes(spark, keeper).write.partitionBy("batch_id").mode("append").parquet(path)
    net = spark.read.parquet(path).groupBy("lhs", "rhs").agg(F.sum(F.when(F.col("change") == "appeared", 1).otherwise(-1)).alias("net"))
    return net.where("net <> 0").select("lhs", "rhs", F.when(F.col("net") > 0, "appeared").otherwise("vanished").alias("change"))


def _line(spark: SparkSession, sf_dir: str, workload: str, parts: int) -> tuple[DataFrame, int]:
    replay = Replay(spark, sf_dir, workload)
    keeper, _ = replay.run(-(-replay.history.ops // parts))
    return consumers.fd_timeline(metrics.fd_changes(spark, keeper, initial=True), keeper.batch_id), keeper.batch_id


def fds_as_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What held after batches 2, 5 and 8 of ten of inserts, from the timeline."""
    line, _ = _line(spark, sf_dir, "W6s", 10)
    return consumers.fds_as_of_each(line, spark.createDataFrame([(2,), (5,), (8,)], "batch_id long"))


def interesting_fds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dependencies that held in nine of ten batches, with at most two columns on the left."""
    line, last = _line(spark, sf_dir, "W2s", 10)
    return consumers.interesting(line, last + 1)


def ablation_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Validations of each combination of strategies, a column for each relation."""
    out = None
    for w in ("W1s", "W6s"):
        replay = Replay(spark, sf_dir, w)
        for name, options in ablation_grid().items():
            log = metrics.batch_log(spark, replay.run(1000, options)[0], name)
            out = log if out is None else out.unionByName(log)
    return metrics.ablation_matrix(out, "validations")


def batch_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The measures of batch times, on events read as a log: value as milliseconds, one change each."""
    log = table(spark, sf_dir, "events").select(F.col("event_type").alias("relation"), F.lit("all").alias("config"), F.lit(1).alias("n_changes"), F.col("value").alias("ms"))
    s = metrics.summarise(log)
    return s.select("relation", *(F.round(c, 3).alias(c) for c in ("runtime_s", "changes_per_s", "avg_ms", "p99_ms", "p95_ms", "p90_ms")))


def maintained_with(workload: str, options: Options, spark: SparkSession, sf_dir: str) -> DataFrame:
    keeper, _ = Replay(spark, sf_dir, workload).run(100, options)
    return relation.fds_frame(spark, keeper.spec, keeper.covers.pos)


def state_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entries of each state table of orders."""
    spec, engine = _engine(spark, sf_dir, "orders")
    covers = discover_hybrid(spec, engine)
    return metrics.state_size(spark, engine, Covers(spec.m, covers.pos))


_SET_COLUMNS = ["o_custkey", "o_orderstatus", "o_orderpriority"]
_SETS = [["o_custkey"], ["o_custkey", "o_orderstatus"], ["o_orderstatus", "o_orderpriority"], ["o_custkey", "o_orderstatus", "o_orderpriority"], []]


def _lattice_sql(cols: list[str]) -> str:
    names = ", ".join(f"CASE WHEN lhs & {1 << i} > 0 THEN '{c}' END" for i, c in enumerate(cols))
    return f"""WITH {oracle.subset_sizes("SELECT * FROM customer", cols)},
judged AS (SELECT lhs, rhs, CASE
  WHEN valid AND EXISTS (SELECT 1 FROM attrs a JOIN candidates d ON d.rhs = c.rhs AND d.lhs = c.lhs - a.b AND d.valid WHERE c.lhs & a.b > 0) THEN 'valid'
  WHEN valid THEN 'minimal'
  WHEN EXISTS (SELECT 1 FROM attrs a JOIN candidates d ON d.rhs = c.rhs AND d.lhs = c.lhs + a.b AND NOT d.valid WHERE c.lhs & a.b = 0) THEN 'invalid'
  ELSE 'maximal non-dependency' END AS status FROM candidates c
  UNION ALL SELECT s.mask, a.i, 'trivial' FROM sizes s JOIN attrs a ON s.mask & a.b > 0)
SELECT concat_ws(',', {names}) AS lhs, (SELECT name FROM attrs WHERE i = rhs) AS rhs, status FROM judged"""


def _contained_sql(missing: int) -> str:
    lacking = "CASE WHEN p.lhs = '' THEN 0 ELSE len(string_split(p.lhs, ',')) - len(list_intersect(string_split(p.lhs, ','), string_split(n.lhs, ','))) END"
    cols = COLUMNS["orders"].split()
    return f"WITH p AS ({oracle.minimal_fds('SELECT * FROM orders', cols)}), n AS ({oracle.maximal_non_fds('SELECT * FROM orders', cols)}) SELECT p.lhs, p.rhs, count(n.rhs) AS n FROM p LEFT JOIN n ON p.rhs = n.rhs AND {lacking} = {missing} GROUP BY 1, 2"


def _registry() -> tuple[dict[str, Query], dict[str, str]]:
    q: dict[str, Query] = {}
    s: dict[str, str] = {}

    def add(name: str, f: Query, sql: str | None = None) -> None:
        q[name] = f
        if sql:
            s[name] = sql

    done = method_sql()
    cust = COLUMNS["customer"].split()
    canonical = lambda c: f"CASE WHEN length(CAST({c} AS VARCHAR)) > {relation.LONG_VALUE} THEN '#' || sha256(CAST({c} AS VARCHAR)) ELSE '=' || CAST({c} AS VARCHAR) END"
    add("scan_relation", scan_relation, "SELECT l_orderkey, l_linenumber, l_returnflag, l_linestatus FROM lineitem WHERE l_quantity > 45")
    add("canonical_values", canonical_values, "SELECT " + ", ".join(f"{canonical(c)} AS {c}" for c in ("doc_id", "text", "lang")) + " FROM documents")
    values = [f"SELECT {i} AS attr, {canonical(c)} AS value, count(*) AS size FROM customer GROUP BY {c}" for i, c in enumerate(cust)]
    add("dictionary_values", dictionary_values, " UNION ALL ".join(values))
    add("encode_rows", encode_rows, "WITH r AS (SELECT row_number() OVER (ORDER BY c_custkey) - 1 AS rid, * FROM customer) SELECT rid, " + ", ".join(f"min(rid) OVER (PARTITION BY {c}) AS {c}" for c in cust) + " FROM r")
    add("unique_values", unique_values, "SELECT " + ", ".join(f"(SELECT count(*) FROM (SELECT 1 FROM customer GROUP BY {c} HAVING count(*) = 1)) AS {c}" for c in cust))
    add("dense_codes", dense_codes, "SELECT c_custkey, dense_rank() OVER (ORDER BY c_acctbal) - 1 AS code FROM customer")
    add("pli_arrays", pli_arrays, "SELECT c_nationkey AS value, c_custkey // 500 AS part, string_agg(CAST(c_custkey AS VARCHAR), ',' ORDER BY c_custkey) AS rids FROM customer GROUP BY 1, 2")
    add("largest_clusters", largest_clusters, "SELECT * FROM (" + " UNION ALL ".join(f"SELECT '{c}' AS attr, {canonical(c)} AS value, count(*) AS size FROM customer GROUP BY {c}" for c in cust) + ") ORDER BY size DESC, attr, value LIMIT 20")
    star = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN embeddings ON l_orderkey % (SELECT count(*) FROM embeddings) = vec_id"
    quantised = lambda i: f"CAST(floor(embedding[{i + 1}] * 8) AS BIGINT)"
    add("star_profile", star_profile, f"SELECT r_name, o_orderpriority, count(*) AS n_rows, count(DISTINCT o_custkey) AS n_customers, CAST(sum({quantised(0)}) AS BIGINT) AS e0, max({quantised(41)}) AS e41 FROM {star} GROUP BY 1, 2")
    three = ("c_custkey", "c_nationkey", "c_mktsegment")
    agree = ", ".join(f"CASE WHEN a.{c} = b.{c} THEN '{c}' END" for c in three)
    last = "(SELECT * FROM customer ORDER BY c_custkey DESC LIMIT 50)"
    add("partner_agree_sets", partner_agree_sets, f"SELECT DISTINCT concat_ws(',', {agree}) AS agree FROM {last} a JOIN customer b ON a.c_custkey <> b.c_custkey AND (a.c_nationkey = b.c_nationkey OR a.c_mktsegment = b.c_mktsegment)")
    add("surviving_rows", surviving_rows, "SELECT CAST(c_custkey AS VARCHAR) AS c_custkey, c_name FROM customer WHERE NOT (c_custkey % 13 = 5 AND c_custkey < 1000)")
    add("stale_witnesses", stale_witnesses, f"SELECT lhs, rhs, true AS proves, true AS judged FROM ({oracle.maximal_non_fds('SELECT * FROM nation', COLUMNS['nation'].split())})")
    add("violating_pairs", lambda spark, sf: validate.violating_pairs(table(spark, sf, "orders"), ["o_custkey"], "o_orderstatus", "o_orderkey"),
        "SELECT o_custkey, min(k) AS key_a, max(k) AS key_b FROM (SELECT o_custkey, min(o_orderkey) AS k FROM orders GROUP BY o_custkey, o_orderstatus) GROUP BY 1 HAVING min(k) < max(k)")
    add("top_violations", lambda spark, sf: validate.top_violations(table(spark, sf, "orders"), ["o_custkey"], "o_orderpriority", 15),
        "SELECT o_custkey, count(DISTINCT o_orderpriority) AS n_values, count(*) AS n_rows FROM orders GROUP BY 1 HAVING count(DISTINCT o_orderpriority) > 1 ORDER BY 2 DESC, 3 DESC, 1 LIMIT 15")
    add("group_histograms", group_histograms,
        "SELECT o_custkey, string_agg(o_orderstatus || ':' || n, ',' ORDER BY o_orderstatus) AS histogram FROM (SELECT o_custkey, o_orderstatus, count(*) AS n FROM orders GROUP BY 1, 2) GROUP BY 1")
    apart = lambda w: f"WITH r AS (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS rn FROM orders) SELECT a.o_custkey, count(*) AS n_pairs, count(*) FILTER (a.o_orderpriority IS NOT DISTINCT FROM b.o_orderpriority) AS n_agree FROM r a JOIN r b ON a.o_custkey = b.o_custkey AND b.rn BETWEEN a.rn + 1 AND a.rn + {w} GROUP BY 1"
    for name, f, w in (("sorted_neighbours", validate.neighbour_agreement, 1), ("null_safe_agreement", validate.neighbour_agreement, 3), ("neighbour_pairs_join", validate.neighbour_agreement_join, 3)):
        add(name, lambda spark, sf, f=f, w=w: f(table(spark, sf, "orders"), "o_custkey", "o_orderkey", "o_orderpriority", w), apart(w))
    count = lambda x: f"SELECT '{','.join(x)}' AS lhs, count(*) AS n_groups FROM (SELECT DISTINCT {', '.join(x) or '1'} FROM orders)"
    add("level_by_grouping_sets", level_by_grouping_sets, " UNION ALL ".join(map(count, _SETS)))
    add("lattice_statuses", lattice_statuses, _lattice_sql(cust))
    for way, sign in (("up", "= 0"), ("down", "> 0")):
        add(f"lattice_{way}", lambda spark, sf, way=way: lattice.lattice_neighbours(spark, 6, way), f"SELECT x AS mask, CAST(bit_count(x) AS INTEGER) AS level, xor(x, b) AS neighbour FROM range(64) t(x), (SELECT CAST(1 << i AS BIGINT) AS b FROM range(6) u(i)) WHERE x & b {sign}")
    for missing in (0, 1):
        add(f"cover_containment_{missing}", partial(cover_containment, missing), _contained_sql(missing))
    add("inverted_cover", inverted_cover, oracle.maximal_non_fds("SELECT * FROM part", COLUMNS["part"].split()))
    add("grouped_by_reduced", grouped_by_reduced, "SELECT c_custkey, c_name, c_mktsegment, count(*) AS n_rows FROM customer GROUP BY 1, 2, 3")
    rel, cols, _ = _GEO["W1s"]
    no_key = f"picked AS (SELECT lhs, rhs FROM candidates c WHERE lhs > 0 AND (SELECT n FROM sizes WHERE mask = c.lhs) < (SELECT n FROM sizes WHERE mask = {(1 << len(cols)) - 1}) AND valid AND"
    add("split_hints", split_hints, f"SELECT lhs, rhs FROM ({oracle.minimal_fds(rel, cols).replace('picked AS (SELECT lhs, rhs FROM candidates c WHERE valid AND', no_key)})")
    add("changes_from_json", changes_from_json, done["snapshot_diff"])
    diff = done["snapshot_diff"]
    add("split_updates", split_updates, f"SELECT c_custkey, 'D' AS op, was AS c_mktsegment FROM ({diff}) WHERE op <> 'I' UNION ALL SELECT c_custkey, 'I', now FROM ({diff}) WHERE op <> 'D'")
    add("ratio_batches", ratio_batches, "SELECT event_id // 124 AS batch_id, count(*) AS n_changes FROM events GROUP BY 1")
    add("change_sessions", change_sessions, """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS starts FROM events),
n AS (SELECT user_id, sum(starts) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM g), c AS (SELECT user_id, session, count(*) AS n FROM n GROUP BY 1, 2)
SELECT user_id, count(*) AS n_sessions, max(n) AS longest FROM c GROUP BY 1""")
    half = "to_timestamp(floor(epoch(ts) / 43200) * 43200 - {back})"
    add("sliding_change_rate", sliding_change_rate, "SELECT strftime(w, '%Y-%m-%d %H') AS start, event_type, count(*) AS n_changes FROM (" + " UNION ALL ".join(f"SELECT {half.format(back=b)} AT TIME ZONE 'UTC' AS w, event_type FROM events" for b in (0, 43200)) + ") GROUP BY 1, 2")
    add("events_with_props", events_with_props, oracle.minimal_fds("SELECT *, hour(ts) AS hour, CAST(regexp_extract(props, '\"k\": (-?[0-9]+)', 1) AS BIGINT) AS k FROM events", ["event_id", "user_id", "event_type", "hour", "k", "props"]))
    add("fd_change_log", fd_change_log, f"SELECT lhs, rhs, change FROM ({done['fd_delta']})")
    w6 = _history_args("W6s")
    add("fds_as_of", fds_as_of, f"SELECT b AS batch_id, lhs, rhs FROM ({oracle.fds_over_time(*w6, 'ops // 10', points='b IN (2, 5, 8)')})")
    add("interesting_fds", interesting_fds, f"SELECT lhs, rhs, CAST(count(*) AS BIGINT) AS lifetime FROM ({oracle.fds_over_time(*_history_args('W2s'), 'ops // 10')}) WHERE arity <= 2 GROUP BY lhs, rhs HAVING count(*) >= 0.9 * 11")
    add("ablation_matrix", ablation_matrix)
    add("batch_summary", batch_summary, "SELECT event_type AS relation, round(sum(value) / 1000, 3) AS runtime_s, round(1000 * count(*) / sum(value), 3) AS changes_per_s, round(avg(value), 3) AS avg_ms, " + ", ".join(f"round(quantile_cont(value, 0.{p}), 3) AS p{p}_ms" for p in (99, 95, 90)) + " FROM events GROUP BY 1")
    add("maintained_declared_keys_w6s", partial(maintained_with, "W6s", Options(keys=(1,))), done["maintained_fds_w6s"])
    add("maintained_inserts_first_w2s", partial(maintained_with, "W2s", Options(order="inserts_first")), done["maintained_fds_w2s"])
    add("maintained_basic_w4s", partial(maintained_with, "W4s", Options.basic()), done["maintained_fds_w4s"])
    ords = COLUMNS["orders"].split()
    counted = [f"SELECT '{n}' AS part, count(*) AS entries FROM ({x})" for n, x in (("encoded rows", "SELECT 1 FROM orders"), ("minimal dependencies", oracle.minimal_fds(_sql("orders"), ords)), ("maximal non-dependencies", oracle.maximal_non_fds(_sql("orders"), ords)))]
    distinct = " + ".join(f"(SELECT count(*) FROM (SELECT DISTINCT {c} FROM orders))" for c in ords)
    add("state_size", state_size, " UNION ALL ".join([*counted, f"SELECT 'dictionary', {distinct}"]))
    return q, s


def queries() -> dict[str, Query]:
    return _registry()[0]


def oracle_sql() -> dict[str, str]:
    return _registry()[1]
