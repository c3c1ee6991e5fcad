"""Score propagation over snapshots: PageRank and seed-started scores in one loop.

All snapshots and all score vectors travel together: a round is one join of scores with links on the source and one sum by
target, whatever the number of vectors. Links and jumps are dealt out by node once and kept so; the sum by target leaves the
new scores dealt out alike, so a round shuffles partial sums and nothing else. Rounds are cut from their lineage on shared
storage.
"""

from __future__ import annotations

import json
from collections.abc import Iterator, Mapping
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import BarrierTaskContext, StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrisk.operators.graphs import encode
from linkrisk.plans.lineage import cut

KEY = ["snap", "node"]
#: Links whose shares are summed in one go.
TOGETHER = 1_000_000


@dataclass(frozen=True)
class RankConfig:
    """alpha: damping. iters: rounds at most. tol: stop when the largest change in `norm` ("l1" or "max") falls below it,
    looked at every check_every rounds. dangling: what nodes without out-links do with their score: "leak" it, spread it
    "uniform"ly, or send it along the "jump". cut_every: rounds between lineage cuts. local_links: graphs of at most so many
    links and nodes, by count, go through the same rounds in one task (only where dangling scores leak and no trace is asked
    for); the rule that stops them is the same, so the plan changes and the scores do not. 0: never. numbered_links: the same
    for larger graphs, whose nodes are numbered first, so that a link takes 16 bytes in its task, one for each snapshot where they
    can run at once."""

    alpha: float = 0.85
    iters: int = 10
    tol: float | None = None
    norm: str = "l1"
    check_every: int = 5
    dangling: str = "leak"
    cut_every: int = 5
    local_links: int = 0
    numbered_links: int = 0


def link_shares(edges: DataFrame, edge_weight: str | None = None) -> DataFrame:
    """(snap, src, dst, share): the part of a source's score that a link carries; edge_weight discounts links in place of
    equal shares (a source whose links weigh less than they count passes on less)."""
    degree = edges.groupBy("snap", "src").agg(F.count("*").alias("out_deg"))
    share = (F.lit(1.0) if edge_weight is None else F.col(edge_weight)) / F.col("out_deg")
    return edges.join(degree, ["snap", "src"]).select("snap", "src", "dst", share.alias("share"))


def propagate(edges: DataFrame, nodes: DataFrame, jumps: Mapping[str, Column | str], config: RankConfig = RankConfig(), edge_weight: str | None = None, trace: list | None = None) -> DataFrame:
    """(snap, node, one column for each jump): scores started from the jump vectors, which are columns of `nodes`.

    trace, if given, gets (round, {vector: residual}) at every look."""
    names, spark = list(jumps), edges.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    shares = cut(link_shares(edges, edge_weight), "link-shares")
    base = cut(nodes.select(*KEY, *[(F.col(j) if isinstance(j, str) else j).cast("double").alias(f"jump_{v}") for v, j in jumps.items()]), "jumps")
    if max(config.local_links, config.numbered_links) and config.dangling == "leak" and trace is None:
        n_links, n_nodes = shares.count(), base.count()
        if max(n_links, n_nodes) <= config.local_links:
            return cut(_rounds_in_one_task(shares, base, names, config), "scores")
        if max(n_links, n_nodes) <= config.numbered_links:
            return _rounds_by_number(shares, base, names, config)
    shares = shares.repartition(parts, "snap", "src").persist(StorageLevel.MEMORY_AND_DISK)
    base = base.repartition(parts, *KEY).persist(StorageLevel.MEMORY_AND_DISK)
    try:
        return _rounds(shares, base, names, config, trace)
    finally:
        shares.unpersist()
        base.unpersist()


def round_of(scores: DataFrame, shares: DataFrame, base: DataFrame, names: list[str], config: RankConfig, inflow_more: dict[str, Column] | None = None) -> DataFrame:
    """Scores after one more round. base may bring columns that inflow_more refers to."""
    sent = scores.withColumnRenamed("node", "src").join(shares, ["snap", "src"])
    got = sent.groupBy("snap", F.col("dst").alias("node")).agg(*[F.sum(F.col(v) * F.col("share")).alias(f"in_{v}") for v in names])
    inflow = {v: F.coalesce(f"in_{v}", F.lit(0.0)) + (inflow_more or {}).get(v, F.lit(0.0)) for v in names}
    return base.join(got, KEY, "left").select(*KEY, *[(config.alpha * inflow[v] + (1 - config.alpha) * F.col(f"jump_{v}")).alias(v) for v in names])


def _rounds(shares: DataFrame, base: DataFrame, names: list[str], config: RankConfig, trace: list | None) -> DataFrame:
    scores = base.select(*KEY, *[F.col(f"jump_{v}").alias(v) for v in names])
    dangling = cut(base.select(*KEY).join(shares.select("snap", F.col("src").alias("node")).distinct(), KEY, "left_anti"), "dangling") if config.dangling != "leak" else None
    total = cut(base.groupBy("snap").agg(F.count("*").alias("n_all"), *[F.sum(f"jump_{v}").alias(f"mass_{v}") for v in names]), "jump-mass") if dangling is not None else None
    for k in range(1, config.iters + 1):
        rows, more = base, None
        if dangling is not None:
            lost = scores.join(dangling, KEY, "left_semi").groupBy("snap").agg(*[F.sum(v).alias(f"lost_{v}") for v in names]).join(total, "snap")
            rows, more = base.join(F.broadcast(lost), "snap", "left"), {}
            for v in names:
                part = 1 / F.col("n_all") if config.dangling == "uniform" else F.try_divide(f"jump_{v}", f"mass_{v}")
                more[v] = F.coalesce(F.coalesce(f"lost_{v}", F.lit(0.0)) * part, F.lit(0.0))
        new = round_of(scores, shares, rows, names, config, more)
        look = config.tol is not None and k % config.check_every == 0
        if look or dangling is not None or k % config.cut_every == 0 or k == config.iters:  # lost mass reads scores a second time
            new = cut(new, "scores")
        if look:
            gone = _residual(scores, new, names, config.norm)
            if trace is not None:
                trace.append((k, gone))
            if max(gone.values()) < config.tol:
                return new
        scores = new
    return scores


def _rounds_in_one_task(shares: DataFrame, base: DataFrame, names: list[str], config: RankConfig) -> DataFrame:
    """The rounds of a graph whose size the caller has counted."""
    alpha, iters, tol, norm, every = config.alpha, config.iters, config.tol, config.norm, config.check_every

    def run(links: pd.DataFrame, starts: pd.DataFrame) -> pd.DataFrame:
        places = pd.MultiIndex.from_frame(starts[KEY])
        ends = [places.get_indexer(pd.MultiIndex.from_arrays([links["snap"], links[c]])) for c in ("src", "dst")]
        inside = (ends[0] >= 0) & (ends[1] >= 0)
        src, dst, share = ends[0][inside], ends[1][inside], links["share"].to_numpy(float)[inside]
        jump = starts[[f"jump_{v}" for v in names]].to_numpy(float)
        now = jump
        for k in range(1, iters + 1):
            inflow = [np.bincount(dst, now[src, v] * share, len(starts)) for v in range(len(names))]
            new = alpha * np.stack(inflow, axis=1) + (1 - alpha) * jump
            gone = np.abs(new - now)
            now = new
            if tol is not None and k % every == 0 and (gone.max() if norm == "max" else gone.sum(axis=0).max()) < tol:
                break
        return pd.concat([starts[KEY], pd.DataFrame(now, columns=names, index=starts.index)], axis=1)

    kinds = ", ".join(f"{c} {base.schema[c].dataType.simpleString()}" for c in KEY)
    whole = [df.withColumn("graph", F.lit(0)).groupBy("graph") for df in (shares, base)]
    return whole[0].cogroup(whole[1]).applyInPandas(run, kinds + "".join(f", {v} double" for v in names))


def _at_once(spark: SparkSession, n: int) -> bool:
    """Whether n tasks can run at the same time and so wait for each other."""
    sc = spark.sparkContext._jsc.sc()
    return n > 1 and spark.conf.get("spark.dynamicAllocation.enabled", "false") != "true" and sc.maxNumConcurrentTasks(sc.resourceProfileManager().defaultResourceProfile()) >= n


def _rounds_by_number(shares: DataFrame, base: DataFrame, names: list[str], config: RankConfig) -> DataFrame:
    """The rounds of a graph whose names would not fit one task: the tasks get numbers. Each snapshot has a task of its own, and
    they tell each other their changes, as the rule that stops the rounds looks at all snapshots together; where so many tasks
    cannot run at once, one has all snapshots. Jumps come as links to -1, -2, ..."""
    alpha, iters, tol, norm, every = config.alpha, config.iters, config.tol, config.norm, config.check_every
    snaps = [r["snap"] for r in base.select("snap").distinct().orderBy("snap").collect()]
    counted = {r["snap"]: r["count"] for r in shares.groupBy("snap").count().collect()}
    ids = cut(encode(base), "node-ids")
    width = ids.count()
    place = reduce(lambda c, at: c.when(F.col("snap") == snaps[at], F.lit(at)), range(len(snaps)), F.when(F.lit(False), F.lit(0)))
    known = cut(base.join(ids, "node").withColumn("at", (place * width + F.col("nid")).cast("int")), "numbered-nodes")
    ends = known.select("snap", "node", "at")
    links = shares.join(ends.select("snap", F.col("node").alias("src"), F.col("at").alias("a")), ["snap", "src"]).join(ends.select("snap", F.col("node").alias("dst"), F.col("at").alias("b")), ["snap", "dst"])
    jumps = known.select("snap", F.col("at").alias("a"), F.explode(F.array(*[F.struct(F.lit(-1 - v).alias("b"), F.col(f"jump_{n}").alias("share")) for v, n in enumerate(names)])).alias("j")).select("snap", "a", "j.b", "j.share")
    slim = links.select("snap", "a", "b", "share").unionByName(jumps)
    apart = _at_once(base.sparkSession, len(snaps))
    size = width if apart else width * len(snaps)
    n_links = [counted.get(t, 0) for t in snaps] if apart else [sum(counted.values())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = BarrierTaskContext.get() if apart else None
        part = task.partitionId() if apart else 0
        most, start = n_links[part], part * size
        src, dst, share = np.empty(most, np.int32), np.empty(most, np.int32), np.empty(most)
        jump, there, n = np.zeros((len(names), size)), np.zeros(size, bool), 0
        for batch in batches:
            a, b, s = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            a = a - start
            for v in range(len(names)):
                mine = b == -1 - v
                jump[v, a[mine]] = s[mine]
                there[a[mine]] = True
            link = b >= 0
            end = n + int(link.sum())
            src[n:end], dst[n:end], share[n:end] = a[link], b[link] - start, s[link]
            n = end
        src, dst, share = src[:n], dst[:n], share[:n]
        order = np.argsort(dst, kind="stable")
        src, dst, share = src[order], dst[order], share[order]
        del order
        cuts = np.unique(np.searchsorted(dst, dst[::TOGETHER])).tolist() + [n]  # a target's links stay together
        pieces = [(i, j, int(dst[i]), dst[i:j] - dst[i]) for i, j in zip(cuts, cuts[1:], strict=False) if j > i]
        del dst
        now = jump.copy()
        for k in range(1, iters + 1):
            gone = []
            for v in range(len(names)):
                new = (1 - alpha) * jump[v]
                for i, j, first, to in pieces:
                    got = np.bincount(to, now[v].take(src[i:j]) * share[i:j])
                    new[first : first + len(got)] += alpha * got
                change = np.abs(new - now[v])
                gone.append(float(change.max(initial=0) if norm == "max" else change.sum()))
                now[v] = new
            if tol is not None and k % every == 0:
                if apart:
                    gone = [(max if norm == "max" else sum)(x) for x in zip(*map(json.loads, task.allGather(json.dumps(gone))), strict=True)]
                if max(gone) < tol:
                    break
        at = np.flatnonzero(there)
        for i in range(0, len(at), 100_000):
            some = at[i : i + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(some + start, pa.int32()), *[pa.array(now[v, some]) for v in range(len(names))]], ["at", *names])

    dealt = slim.repartitionById(len(snaps), place) if apart else slim.coalesce(1)
    done = cut(dealt.select("a", "b", "share").mapInArrow(run, "at int" + "".join(f", {v} double" for v in names), barrier=apart), "numbered-scores")
    return cut(done.join(ends, "at").select(*KEY, *names), "scores")


def _residual(old: DataFrame, new: DataFrame, names: list[str], norm: str) -> dict[str, float]:
    both = new.join(old.select(*KEY, *[F.col(v).alias(f"old_{v}") for v in names]), KEY)
    size = F.max if norm == "max" else F.sum
    row = both.agg(*[size(F.abs(F.col(v) - F.col(f"old_{v}"))).alias(v) for v in names]).first()
    return {v: row[v] or 0.0 for v in names}


def with_jumps(nodes: DataFrame, seeds: DataFrame) -> DataFrame:
    """nodes (snap, node) with n_nodes, is_white, is_spam, n_white, n_spam; seeds outside the graph count for nothing, and a
    node in both sets is spam. Seed sets are curated lists, so they are far smaller than the graph."""
    flags = seeds.groupBy("snap", "node").agg(F.max((F.col("kind") == "spam").cast("int")).alias("s"), F.max((F.col("kind") == "white").cast("int")).alias("w"))
    flagged = nodes.join(flags, KEY, "left").select(*KEY, (F.coalesce("s", F.lit(0)) == 1).alias("is_spam"), ((F.coalesce("w", F.lit(0)) == 1) & (F.coalesce("s", F.lit(0)) == 0)).alias("is_white"))
    sizes = flagged.groupBy("snap").agg(F.count("*").alias("n_nodes"), F.count_if("is_white").alias("n_white"), F.count_if("is_spam").alias("n_spam"))
    return flagged.join(F.broadcast(sizes), "snap")  # one row a snapshot


def core_jumps() -> dict[str, Column]:
    """Uniform jumps, and 1/N on the seeds alone."""
    each = 1 / F.col("n_nodes")
    return {"pr": each, "white": F.when(F.col("is_white"), each).otherwise(0.0), "spam": F.when(F.col("is_spam"), each).otherwise(0.0)}


def seed_normalised_jumps() -> dict[str, Column]:
    """The variant with jumps of 1/|seeds|, so that a vector's jumps add up to one."""
    return {"white": F.when(F.col("is_white"), 1 / F.col("n_white")).otherwise(0.0), "spam": F.when(F.col("is_spam"), 1 / F.col("n_spam")).otherwise(0.0)}


def pagerank(edges: DataFrame, nodes: DataFrame, config: RankConfig = RankConfig(), edge_weight: str | None = None) -> DataFrame:
    """(snap, node, pr)."""
    sizes = nodes.groupBy("snap").agg(F.count("*").alias("n_nodes"))
    return propagate(edges, nodes.join(F.broadcast(sizes), "snap"), {"pr": 1 / F.col("n_nodes")}, config, edge_weight)


def core_rank(edges: DataFrame, nodes: DataFrame, seeds: DataFrame, config: RankConfig = RankConfig()) -> DataFrame:
    """(snap, node, score) started from 1/N on the seeds (snap, node)."""
    sizes = nodes.groupBy("snap").agg(F.count("*").alias("n_nodes"))
    flagged = nodes.join(seeds.select(*KEY).distinct().withColumn("seed", F.lit(True)), KEY, "left").join(F.broadcast(sizes), "snap")
    return propagate(edges, flagged, {"score": F.when(F.col("seed"), 1 / F.col("n_nodes")).otherwise(0.0)}, config)


def white(edges: DataFrame, nodes: DataFrame, seeds: DataFrame, config: RankConfig = RankConfig()) -> DataFrame:
    return core_rank(edges, nodes, seeds.where("kind = 'white'"), config).withColumnRenamed("score", "white")


def spam(edges: DataFrame, nodes: DataFrame, seeds: DataFrame, config: RankConfig = RankConfig()) -> DataFrame:
    return core_rank(edges, nodes, seeds.where("kind = 'spam'"), config).withColumnRenamed("score", "spam")


def all_scores(edges: DataFrame, nodes: DataFrame, seeds: DataFrame, config: RankConfig = RankConfig(), trace: list | None = None) -> DataFrame:
    """(snap, node, pr, white, spam, n_nodes, n_white, n_spam): the three vectors in one loop."""
    flagged = cut(with_jumps(nodes, seeds), "flagged-nodes")
    scores = propagate(edges, flagged, core_jumps(), config, trace=trace)
    return scores.join(F.broadcast(flagged.groupBy("snap").agg(F.first("n_nodes").alias("n_nodes"), F.first("n_white").alias("n_white"), F.first("n_spam").alias("n_spam"))), "snap")


def seed_normalised(edges: DataFrame, nodes: DataFrame, seeds: DataFrame, config: RankConfig = RankConfig()) -> DataFrame:
    """(snap, node, white, spam) by the seed-normalised variant."""
    return propagate(edges, cut(with_jumps(nodes, seeds), "flagged-nodes"), seed_normalised_jumps(), config)


def discounted_pagerank(edges: DataFrame, nodes: DataFrame, emitters: DataFrame, factor: float = 0.5, config: RankConfig = RankConfig()) -> DataFrame:
    """PageRank in which the links of emitters (node) carry only a part of their weight."""
    marked = edges.join(emitters.select(F.col("node").alias("src")).distinct().withColumn("bad", F.lit(True)), "src", "left")
    return pagerank(marked.withColumn("weight", F.when(F.col("bad"), F.lit(factor)).otherwise(1.0)), nodes, config, "weight")


def reach(edges: DataFrame, start: DataFrame, hops: int) -> DataFrame:
    """(snap, node, hop): nodes within so many hops downstream of the start nodes, with the least number of hops."""
    found = cut(start.select(*KEY).distinct().withColumn("hop", F.lit(0)), "reach")
    edge = found
    for k in range(1, hops + 1):
        step = edge.select("snap", F.col("node").alias("src")).join(edges, ["snap", "src"]).select("snap", F.col("dst").alias("node")).distinct()
        edge = cut(step.join(found, KEY, "left_anti").withColumn("hop", F.lit(k)), "reach")
        if not edge.limit(1).count():
            break
        found = found.unionByName(edge)
    return found
