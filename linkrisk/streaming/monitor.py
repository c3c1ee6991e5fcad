"""Structured Streaming: handoff links with per-key state, growth alerts, windows, and online updates of a model."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrisk.operators import graphs, labels, learn
from linkrisk.plans.lineage import fresh_path
from linkrisk.sources.tables import SCHEMAS, append_models

EVENTS = SCHEMAS["events"]


def event_stream(spark: SparkSession, path: str, files_per_batch: int = 1, late: str = "1 day") -> DataFrame:
    """Events from a folder (or from one file that is there already) as they arrive, with a watermark on their time."""
    schema = EVENTS.replace("timestamp_ntz", "timestamp")
    reader = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch)
    folder, _, name = path.rstrip("/").rpartition("/")
    if [f.rpartition("/")[2] for f in spark.read.schema(schema).parquet(path).inputFiles()] == [name]:
        reader, path = reader.option("pathGlobFilter", name), folder
    return reader.parquet(path).withWatermark("ts", late)


def handoff_stream(events: DataFrame, days: int = 10, snaps: int = 3) -> DataFrame:
    """(snap, src, dst) as batch handoff links, from a stream: the state of a key is its last event. Rows of one batch are put
    in order; rows that are older than the last one of their key come too late to link."""
    keyed = events.select("event_id", "ts", F.concat(F.lit("U"), F.col("user_id").cast("string")).alias("user"), graphs.event_key().alias("k"), F.floor((F.dayofmonth("ts") - 1) / days).cast("int").alias("snap")).where(F.col("snap") < snaps)

    def follow(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        last = state.get if state.exists else (-1, "", -1, -1)
        out = []
        for snap, user, at, no in zip(rows["snap"], rows["user"], rows["ts"].astype("int64") // 1000, rows["event_id"], strict=True):
            if (at, no) <= (last[2], last[3]):
                continue
            if snap == last[0] and user != last[1]:
                out.append((int(snap), last[1], user))
            last = (int(snap), user, int(at), int(no))
        state.update(last)
        yield pd.DataFrame(out, columns=["snap", "src", "dst"])

    return keyed.groupBy("k").applyInPandasWithState(follow, "snap int, src string, dst string", "snap int, user string, at long, event_id long", "append", "NoTimeout")


def collect_links(links: DataFrame, path: str) -> None:
    """Runs a link stream over all that is there into a Parquet sink, exactly once."""
    links.writeStream.format("parquet").option("path", path).option("checkpointLocation", f"{path}-progress").trigger(availableNow=True).start().awaitTermination()


def growth_from_stream(spark: SparkSession, events_path: str, trust: DataFrame, survivors: DataFrame, t0: int = 0) -> DataFrame:
    """(t0, node, n_before, n_after, growth) from streamed links and a table of trust: equal to the batch result."""
    path = fresh_path(spark, "handoff-links")
    collect_links(handoff_stream(event_stream(spark, events_path)), path)
    raw = graphs.clean_edges(spark.read.schema("snap int, src string, dst string").parquet(path))
    edges = raw.join(survivors.select(F.col("node").alias("src")), "src", "left_semi").join(survivors.select(F.col("node").alias("dst")), "dst", "left_semi").select("snap", "src", "dst")
    counts = labels.spam_out(edges, trust)
    return labels.growth(counts, labels.population(edges, counts, t0), t0)


def alerts(links: DataFrame, scores: DataFrame, eps: int, before: DataFrame) -> DataFrame:
    """Streamed links joined with the last trust (static, a snapshot's nodes): (src, growth) of nodes whose distinct spam-like
    targets exceed those of the snapshot before by eps. Complete mode; state is one row a source, with its distinct targets."""
    bad = links.join(scores.select(F.col("node").alias("dst"), "rt"), "dst").where("rt < 0").select("src", "dst")
    now = bad.groupBy("src").agg(F.size(F.collect_set("dst")).cast("long").alias("n"))
    return now.join(before.select(F.col("node").alias("src"), F.col("n").alias("n_before")), "src", "left").withColumn("growth", F.col("n") - F.coalesce("n_before", F.lit(0))).where(F.col("growth") >= eps).select("src", "growth")


def tumbling(events: DataFrame, width: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"))


def sliding(events: DataFrame, width: str = "2 days", step: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", width, step)).agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return events.groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"))


def without_repeats(events: DataFrame) -> DataFrame:
    """Each event_id once, as long as repeats arrive within the watermark."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


def near_in_time(left: DataFrame, right: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: events of a user on the right up to `within` after those on the left."""
    a, b = left.alias("a"), right.alias("b")
    return a.join(b, F.expr(f"a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval {within}")).select("a.user_id", F.col("a.event_id").alias("first"), F.col("b.event_id").alias("second"))


def online_update(samples: DataFrame, models_path: str, config: learn.LearnerConfig, features: tuple[str, ...], start: list[float] | None = None):
    """A running query that updates the weights with each micro-batch of labelled nodes and appends every state to the model
    log. Batches are bounded by the source's rate."""
    held = {"w": start}

    def update(batch: DataFrame, epoch: int) -> None:
        held["w"] = learn.partial_fit(held["w"], batch, config, features)
        append_models(batch.sparkSession.createDataFrame([(config.name, -1, held["w"], int(epoch), 0)], learn.MODEL), models_path)

    return samples.writeStream.foreachBatch(update).option("checkpointLocation", f"{models_path}-progress").trigger(availableNow=True).start()
