"""Growth of spam-like out-links between two snapshots, and who counts as an emitter."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkrisk.operators.graphs import snapshot_nodes

POPULATIONS = ("all", "both_snapshots", "has_outlinks", "has_spam_out")


def spam_out(edges: DataFrame, trust: DataFrame, rt_basis: str = "own") -> DataFrame:
    """(snap, node, n): spam-like out-neighbours. rt_basis: trust of the link's own snapshot, or of the first ("base") or the
    last one ("latest") for all."""
    t = trust.select("snap", F.col("node").alias("dst"), "rt")
    if rt_basis == "own":
        joined = edges.join(t, ["snap", "dst"])
    else:
        at = trust.agg((F.min if rt_basis == "base" else F.max)("snap").alias("at"))
        joined = edges.join(t.join(F.broadcast(at), F.col("snap") == F.col("at")).select("dst", "rt"), "dst")
    return joined.where("rt < 0").groupBy("snap", F.col("src").alias("node")).agg(F.count("*").alias("n"))


def population(edges: DataFrame, spam_counts: DataFrame, t0: int, kind: str = "both_snapshots") -> DataFrame:
    """(node) that an interval's labels cover."""
    seen = snapshot_nodes(edges.where(F.col("snap").between(t0, t0 + 1)))
    if kind == "all":
        return seen.select("node").distinct()
    if kind == "has_outlinks":
        return edges.where(F.col("snap") == t0).select(F.col("src").alias("node")).distinct()
    if kind == "has_spam_out":
        return spam_counts.where(F.col("snap").between(t0, t0 + 1)).select("node").distinct()
    if kind != "both_snapshots":
        raise ValueError(kind)
    return seen.groupBy("node").agg(F.count("*").alias("c")).where("c = 2").select("node")


def growth(spam_counts: DataFrame, nodes: DataFrame, t0: int) -> DataFrame:
    """(t0, node, n_before, n_after, growth) for the population's nodes."""
    before = spam_counts.where(F.col("snap") == t0).select("node", F.col("n").alias("n_before"))
    after = spam_counts.where(F.col("snap") == t0 + 1).select("node", F.col("n").alias("n_after"))
    zero = F.lit(0).cast("long")
    both = before.join(after, "node", "full_outer")
    rows = nodes.join(both, "node", "left").select("node", F.coalesce("n_before", zero).alias("n_before"), F.coalesce("n_after", zero).alias("n_after"))
    return rows.select(F.lit(t0).alias("t0"), "node", "n_before", "n_after", (F.col("n_after") - F.col("n_before")).alias("growth"))


def emitters(grown: DataFrame, eps: int, strict: bool = False) -> DataFrame:
    """Adds y: 1 where growth reaches (strict: exceeds) eps, else -1."""
    hit = F.col("growth") > eps if strict else F.col("growth") >= eps
    return grown.withColumn("y", F.when(hit, 1).otherwise(-1))


def growth_table(labelled: DataFrame) -> DataFrame:
    """(t0, grown, unchanged_or_shrunk, emitters)."""
    return labelled.groupBy("t0").agg(F.count_if(F.col("growth") > 0).alias("grown"), F.count_if(F.col("growth") <= 0).alias("unchanged_or_shrunk"), F.count_if(F.col("y") == 1).alias("emitters"))


def emitter_link_share(labelled: DataFrame) -> DataFrame:
    """(t0, new_links, emitter_links, share): new spam links are the sum of positive growth."""
    up = F.when(F.col("growth") > 0, F.col("growth")).otherwise(0)
    sums = labelled.groupBy("t0").agg(F.sum(up).alias("new_links"), F.sum(F.when(F.col("y") == 1, up).otherwise(0)).alias("emitter_links"))
    return sums.withColumn("share", F.try_divide("emitter_links", "new_links"))


def persistence(first: DataFrame, second: DataFrame) -> DataFrame:
    """(n_grown, kept, added, lost): of nodes that grew in the first interval, how the second went (kept: not fewer and not
    more)."""
    both = first.where("growth > 0").select("node").join(second.select("node", F.col("growth").alias("later")), "node")
    return both.agg(F.count("*").alias("n_grown"), F.count_if(F.col("later") == 0).alias("kept"), F.count_if(F.col("later") > 0).alias("added"), F.count_if(F.col("later") < 0).alias("lost"))


def decomposition(edges: DataFrame, trust: DataFrame, t0: int) -> DataFrame:
    """(node, new_links, vanished_links, flipped_links): what the net change of spam-like out-links consists of; links present
    in both snapshots count where their target's trust has changed sides."""
    t = trust.select("snap", F.col("node").alias("dst"), (F.col("rt") < 0).cast("long").alias("bad"))
    at = edges.join(t, ["snap", "dst"])
    old = at.where(F.col("snap") == t0).select("src", "dst", F.col("bad").alias("old_bad"))
    new = at.where(F.col("snap") == t0 + 1).select("src", "dst", F.col("bad").alias("new_bad"))
    both = old.join(new, ["src", "dst"], "full_outer")
    zero = F.lit(0).cast("long")
    return both.groupBy(F.col("src").alias("node")).agg(
        F.sum(F.when(F.col("old_bad").isNull(), F.col("new_bad")).otherwise(zero)).alias("new_links"),
        F.sum(F.when(F.col("new_bad").isNull(), -F.col("old_bad")).otherwise(zero)).alias("vanished_links"),
        F.sum(F.when(F.col("old_bad").isNotNull() & F.col("new_bad").isNotNull(), F.col("new_bad") - F.col("old_bad")).otherwise(zero)).alias("flipped_links"),
    )
