"""Sources, sinks, streaming, SQL functions, generator, and the driver contract."""

from fractions import Fraction

import pytest
from pyspark.sql import functions as F

from tests.conftest import DATA
from twoscan.baselines import others
from twoscan.functions import sqlsurface
from twoscan.operators import rules
from twoscan.operators.miner import two_scan_mine
from twoscan.sources import files
from twoscan.sources.synthetic import Shape, generate
from twoscan.streaming.baskets import ChunkStore, sessions, tumbling
from twoscan.workloads import tiny_baskets


def test_files_in_and_out(spark, tmp_path):
    (tmp_path / "b.txt").write_text("a b b\n\na c\n")
    (tmp_path / "p.csv").write_text("tid,item\n1,a\n1,b\n2,a\n")
    (tmp_path / "j.json").write_text('{"tid": 1, "items": ["b", "a", null]}\n')
    assert sorted(r["items"] for r in files.read_lines(spark, str(tmp_path / "b.txt")).collect()) == [["a", "b"], ["a", "c"]]
    assert sorted((r["tid"], r["items"]) for r in files.read_pairs_csv(spark, str(tmp_path / "p.csv")).collect()) == [(1, ["a", "b"]), (2, ["a"])]
    assert files.read_json(spark, str(tmp_path / "j.json")).first()["items"] == ["a", "b"]
    got = two_scan_mine(tiny_baskets(spark), Fraction(1, 2))
    files.write_itemsets(got.itemsets, str(tmp_path / "sets"))
    assert spark.read.parquet(str(tmp_path / "sets")).where("k = 2").count() == 3
    files.write_rules_csv(rules.rules_exhaustive(got.itemsets, "0.8", 4), str(tmp_path / "rules"))
    assert spark.read.option("header", True).csv(str(tmp_path / "rules")).count() == 3
    files.drain(got.itemsets)


def test_scan_reads_two_columns_and_gets_the_filter(spark):
    df = files.read_table(spark, f"{DATA}/sf0.001/lineitem.parquet", "l_orderkey", "l_suppkey", "l_quantity > 10")
    plan = df._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    scan = plan[plan.index("ReadSchema") :].splitlines()[0]
    assert "l_extendedprice" not in scan and "l_shipdate" not in scan and "GreaterThan(l_quantity,10.0)" in plan


def test_generator_does_not_depend_on_partitions(spark):
    shape = Shape(t=8, i=3, d=300, n=100, l=50)
    a, b = ({r["tid"]: r["items"] for r in generate(spark, shape, 5, n).collect()} for n in (1, 7))
    assert a == b and 5 < sum(map(len, a.values())) / 300 < 9
    assert all(x == sorted(set(x)) for x in a.values())
    sqlsurface.register(spark)
    via = spark.read.format("basket_synth").options(t=8, i=3, d=300, n=100, l=50, seed=5).load()
    assert {r["tid"]: r["items"] for r in via.collect()} == a


def test_sql_functions(spark):
    sqlsurface.register(spark)
    subs = spark.sql("SELECT itemset_subsets(array('a', 'b', 'c')) s").first()["s"]
    assert len(subs) == 6 and ["a", "c"] in subs
    assert spark.sql("SELECT * FROM rule_splits(array('a', 'b', 'c'))").count() == 6


def _stream(spark, tmp_path):
    events = spark.read.parquet(f"{DATA}/sf0.001/events.parquet")
    events.orderBy("ts").coalesce(1).write.parquet(str(tmp_path / "in"))
    return events, spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))


def _run(df, name, tmp_path):
    q = df.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination()


def _batch(events, start):
    return events.groupBy("user_id", start.alias("started")).agg(F.array_sort(F.collect_set("event_type")).alias("items"))


def _rows(df):
    return {(r["user_id"], str(r["started"]), tuple(r["items"])) for r in df.collect()}


def test_stream_baskets_equal_batch_baskets(spark, tmp_path):
    """All windows that the watermark, a day behind the newest event, has closed, and no other."""
    events, stream = _stream(spark, tmp_path)
    _run(tumbling(stream), "days", tmp_path)
    newest = events.agg(F.max(F.col("ts").cast("timestamp"))).first()[0]
    batch = _batch(events, F.date_trunc("day", "ts").cast("timestamp"))
    closed = F.col("started") + F.expr("INTERVAL 1 DAY") <= F.lit(newest) - F.expr("INTERVAL 1 DAY")
    assert _rows(spark.table("days")) == _rows(batch.where(closed)) and spark.table("days").count() > 100


def test_session_baskets_equal_batch_baskets(spark, tmp_path):
    events, stream = _stream(spark, tmp_path)
    _run(sessions(stream), "runs", tmp_path)
    newest = events.agg(F.max(F.col("ts").cast("timestamp"))).first()[0]
    timed = events.withColumn("at", F.col("ts").cast("timestamp"))
    batch = timed.groupBy("user_id", F.session_window("at", "6 hours").alias("w")).agg(F.array_sort(F.collect_set("event_type")).alias("items"), F.count("*").alias("events"))
    batch = batch.where(F.col("w.end") <= F.lit(newest) - F.expr("INTERVAL 1 DAY")).select("user_id", F.col("w.start").alias("started"), "items", "events")
    got = {(*x, n) for x, n in ((tuple(map(str, (r["user_id"], r["started"], r["items"]))), r["events"]) for r in spark.table("runs").collect())}
    want = {(*x, n) for x, n in ((tuple(map(str, (r["user_id"], r["started"], r["items"]))), r["events"]) for r in batch.collect())}
    assert got == want and got


def _clicks(spark, rows):
    return spark.createDataFrame([(i, t, 1, e, 0.0, None) for i, (t, e) in enumerate(rows)], "event_id bigint, ts string, user_id bigint, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))


def test_late_rows_are_left_out_and_windows_slide(spark, tmp_path):
    """The second file brings a row older than the watermark; it changes no basket."""
    first = _clicks(spark, [("2024-01-01 01:00:00", "a"), ("2024-01-01 13:00:00", "b"), ("2024-01-05 00:30:00", "z")])
    for i, part in enumerate((first, _clicks(spark, [("2024-01-01 02:00:00", "late"), ("2024-01-09 00:00:00", "y")]), _clicks(spark, [("2024-01-20 00:00:00", "x")]))):
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "clicks"))
        stream = spark.readStream.schema(first.schema).parquet(str(tmp_path / "clicks"))
        for name, df in (("tumbled", tumbling(stream)), ("slid", tumbling(stream, slide="12 hours"))):
            q = df.writeStream.format("parquet").option("path", str(tmp_path / name)).option("checkpointLocation", str(tmp_path / f"{name}-state")).outputMode("append").trigger(availableNow=True).start()
            q.awaitTermination()
    days = {(str(r["started"]), tuple(r["items"])) for r in spark.read.parquet(str(tmp_path / "tumbled")).collect()}
    assert days == {("2024-01-01 00:00:00", ("a", "b")), ("2024-01-05 00:00:00", ("z",)), ("2024-01-09 00:00:00", ("y",))}
    slid = {(str(r["started"]), tuple(r["items"])) for r in spark.read.parquet(str(tmp_path / "slid")).collect()}
    assert ("2024-01-01 12:00:00", ("b",)) in slid and ("2024-01-01 00:00:00", ("a", "b")) in slid and ("2023-12-31 12:00:00", ("a",)) in slid
    assert not any("late" in items for _, items in slid)


def test_baskets_of_batches_have_names_of_their_own(spark, tmp_path):
    store = ChunkStore(spark, str(tmp_path / "store"), Fraction(1, 2))
    for i in range(3):
        store.add(tiny_baskets(spark), i)
    assert store.baskets().select("tid").distinct().count() == 12


def test_long_itemsets_are_no_silent_null(spark):
    sqlsurface.register(spark)
    with pytest.raises(Exception, match="too many subsets"):
        spark.sql("SELECT itemset_subsets(transform(sequence(1, 17), x -> string(x))) s").collect()


def test_identifier_lists_as_aggregates(spark):
    df = spark.createDataFrame([(0, "a"), (3, "a"), (40_000, "a"), (2, "b")], "pos bigint, item string")
    got = {r["item"]: r["t"] for r in df.groupBy("item").agg(sqlsurface.tidlist("pos").alias("t")).collect()}
    assert got == {"a": [0, 3, 40_000], "b": [2]}
    bits = df.groupBy("item", sqlsurface.bitmap_bucket("pos").alias("n")).agg(F.bitmap_count(sqlsurface.bitmap("pos")).alias("c")).collect()
    assert sorted((r["item"], r["c"]) for r in bits) == [("a", 1), ("a", 2), ("b", 1)]


def test_micro_batches_are_chunks(spark, tmp_path):
    store = ChunkStore(spark, str(tmp_path / "store"), Fraction(1, 2))
    tiny = tiny_baskets(spark)
    for i, part in enumerate((tiny.where("tid <= 2"), tiny.where("tid > 2"))):
        store.add(part, i)
    store.add(tiny.where("tid > 2"), 1)  # a batch written again counts once
    got = {tuple(r["itemset"]): r["cnt"] for r in store.frequent().collect()}
    assert got == {tuple(r["itemset"]): r["cnt"] for r in others.mine_enumerated(tiny, Fraction(1, 2)).itemsets.collect()}


def test_contract(spark):
    import __spark_entry__ as e

    queries, sql = e.queries(), e.oracle_sql()
    assert set(sql) <= set(queries) and len(queries) > 60
    assert e.entry(spark).count() == 55


def test_rule_splits_of_long_itemsets():
    from itertools import islice

    from twoscan.functions import sqlsurface

    cls = getattr(sqlsurface.RuleSplits, "func", sqlsurface.RuleSplits)
    first = list(islice(cls().eval([str(i) for i in range(20)]), 70_000))
    assert len(first) == 70_000 and first[0] == (["0"], [str(i) for i in range(1, 20)])
