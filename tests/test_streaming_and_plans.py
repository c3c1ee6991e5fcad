"""Streams against batch, sources and sinks, and the shape of physical plans."""

import datetime
import os
import re

import pytest
from pyspark.sql import functions as F

from linkrisk.functions.registry import pa_margin, register
from linkrisk.operators import features as feat
from linkrisk.operators import graphs, labels, learn, rank
from linkrisk.plans.workspace import Workspace
from linkrisk.sources import tables
from linkrisk.streaming import monitor


def drain(df, name, mode):
    df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return df.sparkSession.table(name).collect()


def test_streamed_links_equal_batch_also_after_a_restart(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    folder, out = str(tmp_path / "in"), str(tmp_path / "links")
    ordered = events.orderBy("ts", "event_id").withColumn("n", F.monotonically_increasing_id()).toPandas()
    third = len(ordered) // 3
    os.makedirs(folder)

    def land(k):
        part = ordered.iloc[k * third : (k + 1) * third if k < 2 else None].drop(columns="n")
        part["ts"] = part["ts"].astype("datetime64[us]")
        spark.createDataFrame(part).coalesce(1).write.mode("append").parquet(folder)

    land(0)
    land(1)
    monitor.collect_links(monitor.handoff_stream(monitor.event_stream(spark, folder)), out)
    land(2)
    monitor.collect_links(monitor.handoff_stream(monitor.event_stream(spark, folder)), out)  # the same progress folder: goes on
    got = {tuple(r) for r in graphs.clean_edges(spark.read.schema("snap int, src string, dst string").parquet(out)).collect()}
    assert got == {tuple(r) for r in graphs.handoff_edges(events).collect()}


def test_windows_late_rows_and_repeats(spark, tmp_path):
    day = lambda d, h=0: datetime.datetime(2024, 1, d, h)
    schema = monitor.EVENTS.replace("timestamp_ntz", "timestamp")
    folder = str(tmp_path / "late")
    first = [(1, day(1), 7, "view", 1.0, '{"k": 1}'), (1, day(1), 7, "view", 1.0, '{"k": 1}'), (2, day(1, 3), 7, "error", 1.0, '{"k": 1}'), (3, day(9), 8, "view", 1.0, '{"k": 2}')]
    spark.createDataFrame(first, schema).coalesce(1).write.mode("append").parquet(folder)
    spark.createDataFrame([(4, day(1, 1), 9, "view", 1.0, '{"k": 1}'), (5, day(20), 9, "view", 1.0, '{"k": 1}')], schema).coalesce(1).write.mode("append").parquet(folder)
    stream = lambda: monitor.event_stream(spark, folder)
    counted = {(r["window"]["start"].day, r["event_type"]): r["n"] for r in drain(monitor.tumbling(stream()), "tumbling", "complete")}
    assert counted[1, "view"] >= 2 and counted[9, "view"] == 1
    assert sorted(r["event_id"] for r in drain(monitor.without_repeats(stream()), "once", "append"))[:3] == [1, 2, 3]
    assert len(drain(monitor.sliding(stream()), "sliding", "complete")) >= 4
    closed = drain(monitor.sessions(stream()), "sessions", "append")
    assert {r["user_id"] for r in closed} >= {7} and max(r["n"] for r in closed) == 3
    both = drain(monitor.near_in_time(stream(), stream().drop("props"), "4 hours"), "near", "append")
    assert (7, 1, 2) in {tuple(r) for r in both}


def test_alerts_and_online_updates(spark, small, tmp_path):
    links = str(tmp_path / "links")
    spark.createDataFrame([("a", "x"), ("a", "y"), ("a", "x"), ("b", "x")], "src string, dst string").write.parquet(links)
    stream = spark.readStream.schema("src string, dst string").parquet(links)
    scores = spark.createDataFrame([("x", -1.0), ("y", -2.0), ("z", 1.0)], "node string, rt double")
    before = spark.createDataFrame([("b", 1)], "node string, n long")
    assert {tuple(r) for r in drain(monitor.alerts(stream, scores, 1, before), "alerts", "complete")} == {("a", 2)}
    w = Workspace(spark, small, "trade")
    train = w.training(0)
    for k in range(2):
        train.where(learn.hash_bucket(2) == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "labelled"))
    source = spark.readStream.schema(train.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "labelled"))
    config = learn.LearnerConfig("online", "PA1", 0.01, 1)
    monitor.online_update(source, str(tmp_path / "models"), config, feat.FEATURES).awaitTermination()
    log = spark.read.parquet(str(tmp_path / "models")).orderBy("n_updates").collect()
    assert len(log) == 2 and log[0]["w"] != log[1]["w"]
    starts = [learn.partial_fit(None, train.where(learn.hash_bucket(2) == k), config) for k in range(2)]
    assert any(log[0]["w"] == pytest.approx(w0) for w0 in starts)


def test_sources_and_sinks(spark, small, tmp_path):
    edges = spark.createDataFrame([("a", "b"), ("b", "c")], "src string, dst string")
    for fmt in ("parquet", "csv", "json", "orc"):
        path = str(tmp_path / fmt)
        edges.write.format(fmt).option("header", "true").save(path)
        assert {tuple(r) for r in tables.read_edges(spark, path, fmt, 4).collect()} == {(4, "a", "b"), (4, "b", "c")}
    lines = str(tmp_path / "lines")
    spark.createDataFrame([("a b",), (" b\tc ",), ("broken",), ("",)], "value string").write.text(lines)
    assert {tuple(r) for r in tables.read_edges(spark, lines, "text").collect()} == {(0, "a", "b"), (0, "b", "c")}
    by_snap = str(tmp_path / "by_snap")
    tables.write_by_snapshot(Workspace(spark, small, "trade").edges(), by_snap)
    plan = spark.read.parquet(by_snap).where("snap = 1")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(snap" in plan
    with pytest.raises(ValueError):
        spark.createDataFrame([("x",)], "page_id string").write.parquet(str(tmp_path / "pages.parquet"))
        tables.scan(spark, str(tmp_path), "pages")
    register(spark)
    assert spark.sql("select trust_class(relative_trust(2.0D, 1.0D, 0.0D))").first()[0] == "normal"
    assert spark.sql("select url_host('HTTP://A.b/c')").first()[0] == "a.b"
    assert spark.createDataFrame([([1.0, 2.0], [3.0, 4.0])], "w array<double>, x array<double>").select(pa_margin("w", "x")).first()[0] == 11.0


def test_plans(spark, small):
    w = Workspace(spark, small, "trade")
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    shares = rank.link_shares(w.edges())
    joined = w.scores().withColumnRenamed("node", "src").join(shares, ["snap", "src"]).groupBy("snap", "dst").agg(F.sum("pr"))
    assert "BroadcastNestedLoopJoin" not in plan(joined) and "CartesianProduct" not in plan(joined) and "partial_sum" in plan(joined)
    s = learn.samples(w.training(0))
    fit = plan(learn.fit_folds(s, [learn.LearnerConfig()], 5))
    assert fit.count("FlatMapGroupsInPandas") + fit.count("FlatMapGroupsInArrow") >= 1 and "CartesianProduct" not in fit
    pruned = plan(w.table("orders").select("o_orderkey").where("o_orderkey > 5"))
    assert "PushedFilters: [IsNotNull(o_orderkey), GreaterThan(o_orderkey,5)]" in pruned and "o_totalprice" not in pruned


def test_a_round_shuffles_partial_sums_alone(spark, small):
    w = Workspace(spark, small, "trade")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        shares = rank.link_shares(w.edges()).repartition(8, "snap", "src").cache()
        base = w.nodes().withColumn("jump_pr", F.lit(0.1)).repartition(8, "snap", "node").cache()
        assert shares.count() and base.count()
        one = rank.round_of(base.select("snap", "node", F.col("jump_pr").alias("pr")), shares, base, ["pr"], rank.RankConfig())
        two = rank.round_of(one, shares, base, ["pr"], rank.RankConfig())
        plan = two._jdf.queryExecution().executedPlan().toString()
        assert len(re.findall(r"Exchange hashpartitioning\(snap#\d+, dst#\d+, 8\)", plan)) == 2, plan
        assert not re.search(r"Exchange hashpartitioning\(snap#\d+, node#\d+, 8\), ENSURE_REQUIREMENTS", plan), plan
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_layout_does_not_change_results(spark, small):
    w = Workspace(spark, small, "handoff")
    a = rank.pagerank(w.edges().repartition(1), w.nodes()).select("snap", "node", F.round("pr", 9)).collect()
    b = rank.pagerank(w.edges().repartition(13), w.nodes().repartition(5)).select("snap", "node", F.round("pr", 9)).collect()
    assert {tuple(r) for r in a} == {tuple(r) for r in b}
    m = [learn.cross_validate(w.training(0).repartition(n), [learn.LearnerConfig(epochs=3)]).orderBy("fold").collect() for n in (1, 7)]
    assert m[0] == m[1]
    who = {kind: {r["node"] for r in labels.population(w.edges(), w.spam_counts(), 0, kind).collect()} for kind in labels.POPULATIONS}
    assert who["both_snapshots"] <= who["all"] and who["has_outlinks"] <= who["all"] and who["has_spam_out"] <= who["all"] and who["both_snapshots"]


def test_shuffle_files_go_with_a_cut(spark):
    """A cut leaves no shuffle behind, neither of sums nor of joins, whether it ends well or not; other queries keep theirs."""
    from linkrisk.plans import lineage

    blocks = lambda: spark.sparkContext._jsc.sc().env().mapOutputTracker().shuffleStatuses().size()
    before, set_before = blocks(), spark.conf.get(lineage.CLEANUP)
    a, b = (spark.range(5000).selectExpr(f"id % {n} k", "id").groupBy("k").agg(F.sum("id").alias(f"s{n}")) for n in (700, 900))
    got = lineage.cut(a.join(b.hint("merge"), "k"), "shuffled")
    assert blocks() <= before and got.count() == 700
    with pytest.raises(Exception, match="no such number"):
        lineage.cut(a.select("k", F.raise_error(F.lit("no such number")).cast("long").alias("x")), "broken")
    assert spark.conf.get(lineage.CLEANUP) == set_before
