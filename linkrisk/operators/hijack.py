"""Hijack candidates and scores, and the choice of the smoothing."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkrisk.operators.neighbors import witness

LAMBDAS = tuple(range(1, 102, 10))


def witness_edges(enriched: DataFrame) -> DataFrame:
    """(snap, node, witness): the spam-like targets that make a source suspicious."""
    return enriched.where(witness()).select("snap", F.col("src").alias("node"), F.col("dst").alias("witness"))


def candidates(features: DataFrame) -> DataFrame:
    """(snap, node): trusted nodes with a witness. Needs rt and has_witness."""
    return features.where((F.col("rt") >= 0) & F.col("has_witness")).select("snap", "node")


def hijack_score(lam: Column | float) -> Column:
    lam = F.lit(float(lam)) if isinstance(lam, (int, float)) else lam
    product = F.try_divide("o_w_sum", F.col("o_w_n") + lam) * F.try_divide("o_s_sum", F.col("o_s_n") + lam)
    return F.when((F.col("rt") >= 0) & F.col("has_witness"), F.coalesce(product, F.lit(0.0))).otherwise(0.0)


def score(features: DataFrame, lam: float = 11.0) -> DataFrame:
    """Adds hijack; 0 for nodes that are no candidates."""
    return features.withColumn("hijack", hijack_score(lam))


def tune_lambda(features: DataFrame, truth: DataFrame, lams: Iterable[int] = LAMBDAS, k: int = 200) -> DataFrame:
    """(lam, precision): share of hijacked nodes among the k highest scores of the labelled ones, for each lambda; ties by
    node. The best is the first by descending precision, then by lambda."""
    grid = features.sparkSession.createDataFrame([(int(x),) for x in lams], "lam int")
    labelled = features.join(truth.select("node", "is_hijacked"), "node")
    scored = labelled.join(F.broadcast(grid)).withColumn("hijack", hijack_score(F.col("lam")))  # labelled nodes x a few lambdas
    best = Window.partitionBy("lam").orderBy(F.desc("hijack"), "node")
    top = scored.withColumn("r", F.row_number().over(best)).where(F.col("r") <= k)
    return top.groupBy("lam").agg(F.avg(F.col("is_hijacked").cast("double")).alias("precision"))


def best_lambda(swept: DataFrame) -> int:
    return swept.orderBy(F.desc("precision"), "lam").first()["lam"]
