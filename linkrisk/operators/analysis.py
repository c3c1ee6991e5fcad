"""Descriptive measures of emitters and of trust."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def growth_histogram(grown: DataFrame) -> DataFrame:
    """(t0, growth, n_nodes, log2_bin): nodes by number of new spam links."""
    return grown.where("growth > 0").groupBy("t0", "growth").agg(F.count("*").alias("n_nodes")).withColumn("log2_bin", F.floor(F.log2(F.col("growth").cast("double")) + 1e-9).cast("long"))


def trust_histogram(trust: DataFrame) -> DataFrame:
    """(snap, bin, n): bins of width one around whole numbers."""
    return trust.groupBy("snap", F.floor(F.col("rt") + 0.5).cast("long").alias("bin")).agg(F.count("*").alias("n"))


def trust_shares(trust: DataFrame) -> DataFrame:
    """(snap, n, above, below, zero): shares of nodes with positive, negative and no trust."""
    n = F.count("*")
    return trust.groupBy("snap").agg(n.alias("n"), (F.count_if(F.col("rt") > 0) / n).alias("above"), (F.count_if(F.col("rt") < 0) / n).alias("below"), (F.count_if(F.col("rt") == 0) / n).alias("zero"))


def log_bin(x: str, per: int = 1):
    """floor(log2) of a positive number, -1 for others."""
    c = F.col(x).cast("double")
    return F.when(c > 0, F.floor(F.log2(c) * per + 1e-9)).otherwise(-1).cast("long")


def spamout_vs_pr(features: DataFrame, labelled: DataFrame) -> DataFrame:
    """(spam_out_bin, pr_bin, emitter, n): two-dimensional log bins of spam-like out-links and of PageRank times N."""
    rows = features.join(labelled.select("node", "y"), "node").withColumn("pr_n", F.col("pr") * F.col("n_nodes"))
    pr_bin = F.floor(F.log2(F.greatest(F.col("pr_n"), F.lit(1e-9))) + 1e-6).cast("long")
    return rows.groupBy(log_bin("o_s_n").alias("spam_out_bin"), pr_bin.alias("pr_bin"), (F.col("y") == 1).alias("emitter")).agg(F.count("*").alias("n"))


def top_emitters(labelled: DataFrame, k: int = 20) -> DataFrame:
    """(node, growth, n_before, n_after): the k largest growths; ties by node."""
    return labelled.where("y = 1").orderBy(F.desc("growth"), "node").limit(k).select("node", "growth", "n_before", "n_after")


def cumulative_share(grown: DataFrame) -> DataFrame:
    """(growth, n_nodes, share_nodes, share_links): running shares by descending growth, from the histogram."""
    h = grown.where("growth > 0").groupBy("growth").agg(F.count("*").alias("n_nodes"))
    down, whole = Window.orderBy(F.desc("growth")), Window.partitionBy()
    links = F.col("growth") * F.col("n_nodes")
    return h.select("growth", "n_nodes", (F.sum("n_nodes").over(down) / F.sum("n_nodes").over(whole)).alias("share_nodes"), (F.sum(links).over(down) / F.sum(links).over(whole)).alias("share_links"))


def watchlist(scored: DataFrame, k: int = 20) -> DataFrame:
    """(node, margin): the nodes to watch, by margin; ties by node."""
    return scored.orderBy(F.desc("margin"), "node").limit(k).select("node", "margin")
