"""The experiments' relations and histories on the given tables."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .relation import RelationSpec
from .sources.changes import DonorHistory, numbered


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def geo(df: DataFrame, spark: SparkSession, sf_dir: str, nation_col: str) -> DataFrame:
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    return df.join(nation, F.col(nation_col) == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))


def date_parts(df: DataFrame, col: str, names: str = "ymdqw") -> tuple[DataFrame, list[str]]:
    make = {"y": F.year, "m": F.month, "d": F.dayofmonth, "q": F.quarter, "w": F.dayofweek, "k": F.weekofyear, "t": lambda c: F.date_format(c, "yyyy-MM")}
    new = {f"{col}_{n}": make[n](F.col(col)) for n in names}
    return df.withColumns(new), list(new)


def supplier_geo(spark, sf_dir):
    cols = "s_suppkey s_name s_nationkey s_acctbal n_name n_regionkey r_name".split()
    return geo(table(spark, sf_dir, "supplier"), spark, sf_dir, "s_nationkey"), cols, ["s_suppkey"]


#: Empty columns of the wide relation; with them its masks have more than one word.
EMPTY = 63


def supplier_wide(spark, sf_dir):
    """Suppliers with their geography and 63 columns that no row fills."""
    df, cols, order = supplier_geo(spark, sf_dir)
    new = {f"empty_{i}": F.lit(None).cast("string") for i in range(EMPTY)}
    return df.withColumns(new), cols + list(new), order


def customer_geo(spark, sf_dir):
    cols = "c_custkey c_name c_nationkey c_acctbal c_mktsegment n_name n_regionkey r_name".split()
    return geo(table(spark, sf_dir, "customer"), spark, sf_dir, "c_nationkey"), cols, ["c_custkey"]


def wide_star(spark, sf_dir):
    """83 columns: the full star, date parts and 42 quantised vector dimensions."""
    t = lambda n: table(spark, sf_dir, n)
    line, orders = date_parts(t("lineitem"), "l_shipdate"), date_parts(t("orders"), "o_orderdate")
    supplier = t("supplier").withColumnsRenamed({})
    star = line[0].join(orders[0], F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
    star = geo(star.join(supplier, F.col("l_suppkey") == F.col("s_suppkey")), spark, sf_dir, "s_nationkey")
    vectors = t("embeddings").select(F.col("vec_id").alias("_v"), *(F.floor(F.col("embedding")[i] * 8).cast("long").alias(f"e{i}") for i in range(42)))
    star = star.join(vectors, F.col("l_orderkey") % t("embeddings").count() == F.col("_v"))
    cols = t("lineitem").columns + t("orders").columns[1:] + t("customer").columns[1:] + t("part").columns[1:] + t("supplier").columns[1:] + ["n_name", "n_regionkey", "r_name"] + line[1] + orders[1] + [f"e{i}" for i in range(42)]
    return star, cols, t("lineitem").columns


def flagged_orders(spark, sf_dir, flags: int):
    """Orders with customer, geography, coarse dates and amounts, and whether each of some vector dimensions is far out: most rows agree in most of these columns, as they do in wide real tables."""
    t = lambda n: table(spark, sf_dir, n)
    df = geo(t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey")), spark, sf_dir, "c_nationkey")
    df, parts = date_parts(df, "o_orderdate", "yqmt")
    far = [(f"e{i}_{'up' if sign > 0 else 'down'}", sign * F.col("embedding")[i] > 0.3) for sign in (1, -1) for i in range(64)][:flags]
    vectors = t("embeddings")
    df = df.join(vectors, F.col("o_orderkey") % vectors.count() == F.col("vec_id"))
    df = df.withColumns({"price_100000": F.floor(F.col("o_totalprice") / 100_000), "acct_sign": F.signum("c_acctbal"), **{n: c.cast("int") for n, c in far}})
    cols = "o_orderkey o_orderstatus o_orderpriority c_mktsegment c_nationkey n_name n_regionkey r_name".split() + parts + ["price_100000", "acct_sign"] + [n for n, _ in far]
    return df, cols, ["o_orderkey"]


def orders_83(spark, sf_dir):
    """83 columns, of which 64 are the same in all rows and 3 are first filled by rows that come later, as many columns of wide real tables are."""
    df, cols, order = flagged_orders(spark, sf_dir, 2)
    new = {f"empty_{i}": F.lit(None).cast("string") for i in range(64)} | {f"late_{i}": F.when(F.col("o_orderkey") > 4500 + 900 * i, F.col("o_orderkey") % (i + 2)) for i in range(3)}
    return df.withColumns(new), cols + list(new), order


def orders_26(spark, sf_dir):
    return flagged_orders(spark, sf_dir, 12)


def orders_wide(spark, sf_dir):
    """26 columns: orders with customer and geography, date parts, price buckets and remainders."""
    df = geo(table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")), spark, sf_dir, "c_nationkey")
    df, parts = date_parts(df, "o_orderdate", "ymdqwkt")
    more = {f"price_{n}": F.floor(F.col("o_totalprice") / n) for n in (1000, 10_000, 100_000)} | {"acct_sign": F.signum("c_acctbal"), "order_7": F.col("o_orderkey") % 7, "cust_10": F.col("o_custkey") % 10}
    cols = table(spark, sf_dir, "orders").columns + ["c_name", "c_nationkey", "c_acctbal", "c_mktsegment", "n_name", "n_regionkey", "r_name"] + parts + list(more)
    return df.withColumns(more), cols, ["o_orderkey"]


def orders_medium(spark, sf_dir):
    """The 19 of them that are not made from numbers of the same row."""
    df, cols, order = orders_wide(spark, sf_dir)
    return df, [c for c in cols if not c.startswith(("price_", "acct_", "order_7", "cust_10", "o_orderdate_t"))], order


def orders_narrow(spark, sf_dir):
    df = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return df, [*table(spark, sf_dir, "orders").columns, "c_mktsegment"], ["o_orderkey"]


def lines(spark, sf_dir):
    """18 columns: line items with part and supplier."""
    df = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey")).join(table(spark, sf_dir, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    line = table(spark, sf_dir, "lineitem").columns
    return df, [*line, "p_name", "p_brand", "p_type", "p_size", "p_retailprice", "s_nationkey", "s_acctbal"], line


def lines_narrow(spark, sf_dir):
    """7 columns of line items with part and supplier, at full length."""
    df, _, line = lines(spark, sf_dir)
    return df, "l_orderkey l_partkey l_suppkey l_returnflag l_linestatus p_brand s_nationkey".split(), line


def events(spark, sf_dir):
    return table(spark, sf_dir, "events"), table(spark, sf_dir, "events").columns, ["event_id"]


@dataclass(frozen=True)
class Workload:
    """relation: a function above; the history's numbers; stands_for: the published relation it takes the place of.

    Without a number of changes the history takes in the whole table: n0 of a
    thousand rows are there at first, and changes go on until all others came.
    """

    relation: object
    n0: int
    ops: int | None
    p_ins: int
    p_del: int
    stands_for: str = ""

    def load(self, spark: SparkSession, sf_dir: str) -> tuple[DonorHistory, DataFrame]:
        """The history, and its rows numbered from 0."""
        df, cols, order = self.relation(spark, sf_dir)
        spec = RelationSpec(self.relation.__name__, tuple(cols))
        n0, ops = self.n0, self.ops
        if ops is None:
            total = df.count()
            n0 = max(1, total * self.n0 // 1000)
            ops = 1000 * -(-(total - n0) // self.p_ins)
            return DonorHistory(spec, n0, ops, self.p_ins, self.p_del), numbered(df, spec, order, total)
        return DonorHistory(spec, n0, ops, self.p_ins, self.p_del), numbered(df, spec, order, n0 + ops)


WORKLOADS = {
    "W1": Workload(supplier_geo, 62, 1463, 43, 2, "cpu"),
    "W2": Workload(customer_geo, 1600, 10_000, 10, 6, "disease"),
    "W3": Workload(orders_83, 3655, 5647, 649, 5, "actor"),
    "W4": Workload(orders_26, 12_451, 12_614, 961, 0, "single"),
    "W4x": Workload(orders_wide, 12_451, 12_614, 961, 0, "single, derived columns"),
    "W4m": Workload(orders_medium, 12_451, 12_614, 961, 0, "single, 19 columns"),
    "W4n": Workload(orders_narrow, 1245, 2000, 961, 0, "single, narrow"),
    "W5": Workload(lines, 550_000, 25_470, 618, 37, "artist"),
    "W5n": Workload(lines_narrow, 550_000, 25_470, 618, 37, "artist, narrow"),
    "W6": Workload(events, 1054, 10_000, 1000, 0, "claims"),
    "W2l": Workload(customer_geo, 1600, 361_828, 10, 6, "disease, all its changes"),
    "W6l": Workload(events, 1054, 98_946, 1000, 0, "claims, all events"),
    "W1s": Workload(supplier_geo, 620, None, 43, 2),
    "W1w": Workload(supplier_wide, 620, None, 43, 2),
    "W2s": Workload(customer_geo, 970, None, 10, 6),
    "W4s": Workload(orders_narrow, 900, None, 961, 0),
    "W6s": Workload(events, 900, None, 1000, 0),
}
