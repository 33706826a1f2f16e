"""Formats, bucketed tables, operators and streams against their batch twins."""

import time

import pytest
from pyspark.sql import functions as F

from winglattice import measures as ms
from winglattice.functions.sqlfns import pair_best_function, register
from winglattice.operators import relational as rel
from winglattice.sources import tables
from winglattice.sources.graphs import GRAPHS, edges_sql, graph, toy
from winglattice.streaming import events as ev

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


@pytest.mark.parametrize("name", sorted(GRAPHS))
def test_graphs_agree_with_sql(spark, duck, name):
    want = duck("sf0.001").execute(f"select edge_id, l, r, w, p_bp, p_thr from ({edges_sql(name)})").fetchall()
    assert rows(graph(spark, SF, name).select("edge_id", "l", "r", "w", "p_bp", "p_thr")) == sorted(want, key=repr)


@pytest.mark.parametrize("fmt", ["parquet", "orc", "csv", "tsv", "json", "text"])
def test_edge_lists_in_other_formats(spark, tmp_path, fmt):
    e = toy(spark, "f4")
    plain = e.select("l", "r", "w", "p_bp")
    path = str(tmp_path / fmt)
    if fmt == "text":
        plain.select(F.concat_ws(" ", *plain.columns).alias("value")).write.text(path)
    elif fmt in ("csv", "tsv"):
        plain.write.option("header", True).option("sep", "\t" if fmt == "tsv" else ",").csv(path)
    else:
        plain.write.format(fmt).save(path)
    assert rows(tables.read_edges(spark, path, fmt)) == rows(e)


def test_views_and_tables(spark):
    tables.register_views(spark, SF)
    assert spark.sql("select count(*) c from g2").first()["c"] == 5382
    tables.save_bucketed(graph(spark, SF, "g7"), "g7_bucketed", "r", 4)
    t = spark.table("g7_bucketed")
    assert t.count() == graph(spark, SF, "g7").count()
    both = t.alias("a").join(t.alias("b"), "r").select("r")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        assert "Exchange" not in both._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    spark.sql("drop table g7_bucketed")
    with pytest.raises(ValueError):
        tables.load_table(spark, SF, "nothing")


def test_sql_functions(spark):
    register(spark)
    r = spark.sql("select ub_trials(0.05, 0.1, 0.1) t, ub_ratio(0.5, 1, 0.05) r, ub_capture(0.1, 20) c").first()
    assert (r["t"], round(r["r"], 6), round(r["c"], 5)) == (23966, 4.5, 0.87842)
    assert spark.sql("select count(*) c from possible_worlds(4)").first()["c"] == 64
    best = spark.createDataFrame([(1, 5), (1, 3), (1, 5), (2, 4)], "k int, w bigint").groupBy("k").agg(pair_best_function()("w").alias("b"))
    assert rows(best) == [(1, 10), (2, None)]


def test_sketches_are_close(spark):
    from winglattice.catalog import QUERIES

    got = QUERIES["op_sketches"](spark, SF).first()
    e = graph(spark, SF, "g2")
    assert abs(got["n_left"] - e.select("l").distinct().count()) <= 15
    assert got["quartiles"] == e.agg(F.percentile_approx("w", [0.25, 0.5, 0.75], 100_000).alias("q")).first()["q"]


def test_range_and_salted_joins(spark):
    p = spark.range(0, 50).withColumnRenamed("id", "x")
    r = spark.createDataFrame([(0, 5, 17), (1, 17, 17), (2, 40, 200), (3, -9, 1)], "k int, lo bigint, hi bigint")
    want = sorted(((x, k) for x in range(50) for k, lo, hi in ((0, 5, 17), (1, 17, 17), (2, 40, 200), (3, -9, 1)) if lo <= x < hi), key=repr)
    assert rows(rel.range_join(p, "x", r, "lo", "hi", 7).select("x", "k")) == want
    big = spark.createDataFrame([(1, i) for i in range(40)] + [(2, 0)], "k int, v int")
    small = spark.createDataFrame([(1, "a"), (2, "b")], "k int, n string")
    assert rows(rel.salted_join(big, small, "k", 4).select("k", "v", "n")) == rows(big.join(small, "k").select("k", "v", "n"))


def test_memory_and_time(spark):
    e = toy(spark, "f4")
    m = ms.measure(spark, lambda: e)
    assert m["rows"] == 9 and m["finished"]


def run(stream, mode):
    q = stream.writeStream.format("memory").queryName("t").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


@pytest.mark.parametrize("make", [ev.tumbling_edges, ev.sliding_edges, ev.session_edges])
def test_windows_of_a_stream_equal_batch(spark, make):
    run(make(ev.stream_events(spark, SF)), "complete")
    assert rows(spark.table("t")) == rows(make(ev.batch_events(spark, SF)))


def test_dedupe_joins_and_observation(spark):
    s = ev.stream_events(spark, SF)
    run(ev.dedupe(s).select("event_id"), "append")
    assert spark.table("t").count() == ev.batch_events(spark, SF).select("event_id").distinct().count()
    run(ev.click_to_purchase(ev.stream_events(spark, SF), ev.stream_events(spark, SF)), "append")
    b = ev.batch_events(spark, SF)
    assert rows(spark.table("t")) == rows(ev.click_to_purchase(b, b))
    static = spark.read.parquet(f"{SF}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    run(ev.with_static(ev.stream_events(spark, SF), static, "user_id").select("event_id", "c_mktsegment"), "append")
    assert spark.table("t").count() == ev.with_static(b, static, "user_id").count()


def test_late_rows_are_counted(spark, tmp_path):
    """Three files in order: a day ahead, rows within the delay, rows beyond it."""
    day = 86_400
    for n, (first, count) in enumerate(((10 * day, 40), (9.5 * day, 30), (2 * day, 25))):
        spark.range(count).selectExpr(f"id + {100 * n} as event_id", f"timestamp_seconds({first} + id) as ts").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        time.sleep(1.1)  # files are read by their time
    s = spark.readStream.schema("event_id bigint, ts timestamp").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    run(ev.late_counter(s, "1 day", 4), "update")
    t = spark.table("t").groupBy("bucket").agg(F.max("rows").alias("rows"), F.max("late").alias("late")).agg(F.sum("rows"), F.sum("late")).first()
    assert tuple(t) == (95, 25)


def test_running_hits(spark, tmp_path):
    w = spark.createDataFrame([(t, 1, 2, 1, 2 + t % 2, 5) for t in range(7)], "trial bigint, l1 bigint, l2 bigint, r1 bigint, r2 bigint, w bigint")
    w.coalesce(1).write.parquet(str(tmp_path / "w"))
    s = spark.readStream.schema(w.schema).parquet(str(tmp_path / "w"))
    run(ev.running_hits(s), "update")
    assert rows(spark.table("t")) == [(1, 2, 1, 2, 5, 4), (1, 2, 1, 3, 5, 3)]


def test_leaders_refresh_with_every_batch(spark, tmp_path):
    e = toy(spark, "f4")
    e.coalesce(1).write.parquet(str(tmp_path / "edges"))
    s = spark.readStream.schema(e.schema).parquet(str(tmp_path / "edges"))
    q = ev.refresh_leaders(s, str(tmp_path / "out"), 60, 64).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out"))
    assert got.where("w = 10").count() == 2
