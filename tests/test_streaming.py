import json

from depkeeper.engines import LocalEngine
from depkeeper.maintain import bootstrap
from depkeeper.sources.changes import change_schema, read_changes
from depkeeper.streaming import run as streaming
from pyspark.sql import functions as F
from pyspark.sql import types as T
from test_maintain import FINAL, NEW, PEOPLE, SPEC

ROW = T.StructType([T.StructField("f", T.StringType()), T.StructField("l", T.StringType()), T.StructField("z", T.LongType()), T.StructField("c", T.StringType())])


def put(folder, name, rows):
    folder.mkdir(exist_ok=True)
    (folder / name).write_text("\n".join(json.dumps(r) for r in rows))


def as_row(x):
    return dict(zip("flzc", x, strict=True))


def test_a_stream_of_changes(spark, tmp_path):
    keeper = bootstrap(SPEC, LocalEngine(SPEC, list(PEOPLE.values()), list(PEOPLE)))
    put(tmp_path / "in", "1.json", [{"seq": 1, "op": "I", "key": k, "after": as_row(v), "ts": "2024-01-01T00:00:00Z"} for k, v in NEW.items()] + [{"seq": 0, "op": "D", "key": 3, "before": as_row(PEOPLE[3]), "ts": "2024-01-01T00:00:00Z"}])
    signals = []
    changes = read_changes(spark, str(tmp_path / "in"), "json", ROW, streaming=True)
    streaming.run(changes, keeper, str(tmp_path / "check"), signals.append).awaitTermination()
    assert (set(keeper.covers.pos), set(keeper.covers.neg)) == FINAL and len(signals) == 1
    put(tmp_path / "in", "2.json", [{"seq": 9, "op": "U", "key": 6, "before": as_row(NEW[6]), "after": as_row(NEW[6]), "ts": "2023-01-01T00:00:00Z"}])
    streaming.run(read_changes(spark, str(tmp_path / "in"), "json", ROW, streaming=True), keeper, str(tmp_path / "check"), signals.append).awaitTermination()
    assert (set(keeper.covers.pos), set(keeper.covers.neg)) == FINAL and len(signals) == 2


def test_windows_and_repeated_deliveries(spark, tmp_path):
    rows = [{"seq": i % 40, "op": "I", "key": i, "ts": f"2024-01-01T{i // 4:02d}:{i % 4 * 15:02d}:00Z"} for i in range(40)]
    put(tmp_path / "in", "1.json", rows)
    read = lambda: read_changes(spark, str(tmp_path / "in"), "json", ROW, streaming=True)
    for name, df, mode in (("rate", streaming.change_rate(read(), "1 hour"), "append"), ("once", streaming.dedup_changes(read()), "append"), ("slide", streaming.change_rate(read(), "2 hours", "1 hour"), "append")):
        df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start().awaitTermination()
    assert spark.table("rate").where("n_changes <> 4").count() == 0 and spark.table("rate").count() >= 8
    assert spark.table("once").count() == 40 and spark.table("slide").count() > 8


def test_change_schema_reads_batches(spark, tmp_path):
    put(tmp_path / "in", "1.json", [{"seq": 1, "op": "I", "key": 1, "after": as_row(PEOPLE[1])}])
    df = read_changes(spark, str(tmp_path / "in"), "json", ROW)
    assert df.schema == change_schema(ROW) and df.select(F.col("after.c")).first().c == "Potsdam"


def test_counters_of_fixed_dependencies(spark, tmp_path):
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        cells = [{"fd": "z>c", "key": "1", "value": v, "sign": s} for v, s in (("a", 1), ("a", 1), ("b", 1), ("b", -1))] + [{"fd": "z>c", "key": "2", "value": v, "sign": 1} for v in "ab"]
        put(tmp_path / "in", "1.json", cells)
        df = spark.readStream.schema("fd string, key string, value string, sign int").json(str(tmp_path / "in"))
        out = streaming.GroupCounter().apply(df)
        out.writeStream.format("memory").queryName("counters").outputMode("update").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination()
        assert {(r.key, r.n_values) for r in spark.table("counters").collect()} == {("1", 1), ("2", 2)}
    finally:
        spark.conf.set(provider, before)
