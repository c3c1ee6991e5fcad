"""Accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def confusion(scored: DataFrame, by: list[str]) -> DataFrame:
    """(by, tp, fp, fn, tn, precision, recall, f1) from y and predicted in {1, -1}; undefined measures are 0."""
    hit, truth = F.col("predicted") == 1, F.col("y") == 1
    counts = scored.groupBy(*by).agg(F.count_if(hit & truth).alias("tp"), F.count_if(hit & ~truth).alias("fp"), F.count_if(~hit & truth).alias("fn"), F.count_if(~hit & ~truth).alias("tn"))
    return with_measures(counts)


def with_measures(counts: DataFrame) -> DataFrame:
    zero = F.lit(0.0)
    p, r = F.coalesce(F.try_divide("tp", F.col("tp") + F.col("fp")), zero), F.coalesce(F.try_divide("tp", F.col("tp") + F.col("fn")), zero)
    return counts.withColumn("precision", p).withColumn("recall", r).withColumn("f1", F.coalesce(F.try_divide(2 * F.col("precision") * F.col("recall"), F.col("precision") + F.col("recall")), zero))


def over_folds(by_fold: DataFrame, by: list[str]) -> DataFrame:
    """Means over folds, and the pooled F for contrast."""
    sums = by_fold.groupBy(*by).agg(F.avg("precision").alias("precision"), F.avg("recall").alias("recall"), F.avg("f1").alias("f1"), *[F.sum(c).alias(c) for c in ("tp", "fp", "fn")])
    pooled = F.coalesce(F.try_divide(2 * F.col("tp"), 2 * F.col("tp") + F.col("fp") + F.col("fn")), F.lit(0.0))
    return sums.withColumn("pooled_f1", pooled).drop("tp", "fp", "fn")


def random_selection(labelled: DataFrame, share: float = 0.5) -> DataFrame:
    """(prevalence, precision, recall, f1) of picking that share of nodes by chance, in closed form."""
    p = labelled.agg(F.avg((F.col("y") == 1).cast("double")).alias("prevalence"))
    return p.select("prevalence", F.col("prevalence").alias("precision"), F.lit(share).alias("recall"), (2 * F.col("prevalence") * share / (F.col("prevalence") + share)).alias("f1"))


def drop_from_all(means: DataFrame) -> DataFrame:
    """(config, drop_precision, drop_recall, drop_f1): what each ablation costs against all features."""
    full = means.where("config = 'All'").select(*[F.col(c).alias(f"all_{c}") for c in ("precision", "recall", "f1")])
    return means.join(F.broadcast(full)).select("config", *[(F.col(f"all_{c}") - F.col(c)).alias(f"drop_{c}") for c in ("precision", "recall", "f1")])
