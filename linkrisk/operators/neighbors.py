"""Measures of a node's normal-like (trust >= 0) and spam-like (trust < 0) neighbours on both sides."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def enrich(edges: DataFrame, scores: DataFrame) -> DataFrame:
    """Links with trust, white and spam score of both ends."""
    s = scores.select("snap", "node", "rt", "white", "spam")
    for end in ("dst", "src"):
        edges = edges.join(s.select("snap", F.col("node").alias(end), *[F.col(c).alias(f"{c}_{end}") for c in ("rt", "white", "spam")]), ["snap", end])
    return edges


#: Scores that differ by this share are equal: sums of the same parts differ so by the order of adding.
SAME = 1e-12


def witness() -> Column:
    """On an enriched link: its target is spam-like, less white and more spammy than its source."""
    return (F.col("rt_dst") < 0) & (F.col("white_dst") < F.col("white_src") * (1 - SAME)) & (F.col("spam_dst") * (1 - SAME) > F.col("spam_src"))


def _splits(prefix: str, rt: str) -> list[Column]:
    out = []
    for side, inside in (("w", F.col(rt) >= 0), ("s", F.col(rt) < 0)):
        total = F.coalesce(F.sum(F.when(inside, F.abs(rt))), F.lit(0.0))
        n = F.count_if(inside)
        out += [n.alias(f"{prefix}_{side}_n"), total.alias(f"{prefix}_{side}_sum"), F.coalesce(F.try_divide(total, n), F.lit(0.0)).alias(f"{prefix}_{side}_avg")]
    return out


def out_features(enriched: DataFrame) -> DataFrame:
    """(snap, node, six out-side measures, has_witness): one sum by source; witnesses are never listed."""
    return enriched.groupBy("snap", F.col("src").alias("node")).agg(*_splits("o", "rt_dst"), F.bool_or(witness()).alias("has_witness"))


def in_features(enriched: DataFrame) -> DataFrame:
    """(snap, node, six in-side measures)."""
    return enriched.groupBy("snap", F.col("dst").alias("node")).agg(*_splits("i", "rt_src"))
