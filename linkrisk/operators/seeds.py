"""Seed sets SEED(snap, node, kind, rule): rules, review lists and their union."""

from __future__ import annotations

import re
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Terms that mark a spam host, as published, and one that the given hosts use.
SPAM_TERMS = ("porn", "casino", "cheap", "download", "free-bets")


def white_top_rank(scores: DataFrame, k: int, approved: DataFrame) -> DataFrame:
    """(snap, node): approved nodes (a reviewed list) among the k of highest PageRank in a snapshot; ties by node."""
    best = Window.partitionBy("snap").orderBy(F.desc("pr"), "node")
    return scores.select("snap", "node", F.row_number().over(best).alias("r")).where(F.col("r") <= k).join(approved.select("node"), "node", "left_semi").select("snap", "node")


def by_suffix(nodes: DataFrame, suffixes: Iterable[str]) -> DataFrame:
    test = F.lit(False)
    for s in suffixes:
        test = test | F.col("node").endswith(s)
    return nodes.where(test)


def by_keyword(nodes: DataFrame, terms: Iterable[str] = SPAM_TERMS) -> DataFrame:
    return nodes.where(F.col("node").rlike("|".join(re.escape(t) for t in terms)))


def by_predicate(df: DataFrame, condition: Column | str) -> DataFrame:
    return df.where(condition)


def spam(keyword: DataFrame, components: Iterable[DataFrame]) -> DataFrame:
    """(snap, node): keyword hosts and the members of large components."""
    out = keyword.select("snap", "node")
    for c in components:
        out = out.union(c.select("snap", "node"))
    return out.distinct()


def resolve(white: DataFrame, spam: DataFrame) -> DataFrame:
    """SEED without overlap: a node in both sets is spam."""
    s = spam.select("snap", "node").distinct()
    w = white.select("snap", "node").distinct().join(s, ["snap", "node"], "left_anti")
    return w.withColumn("kind", F.lit("white")).union(s.withColumn("kind", F.lit("spam")))


def sizes(seeds: DataFrame) -> DataFrame:
    """(snap, kind, n)."""
    return seeds.groupBy("snap", "kind").agg(F.count("*").alias("n"))
