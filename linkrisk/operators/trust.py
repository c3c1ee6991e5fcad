"""Relative trust: the log ratio of white to spam score, corrected for the sizes of the seed sets."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Floors are this share of a seed's mean start (phi * seeds / N^2); trust nearer to zero than ZERO_EPS is zero.
PHI, ZERO_EPS = 1e-3, 1e-12


def delta(n_white: int, n_spam: int, base: float | None = None) -> float:
    """The correction; the number of nodes cancels out."""
    value = math.log(n_white) - math.log(n_spam)
    return value / math.log(base) if base else value


def relative_trust(scores: DataFrame, zero: str = "seed_floor", base: float | None = None, correct: bool = True, normalised: bool = False) -> DataFrame:
    """scores (snap, node, white, spam, n_nodes, n_white, n_spam) plus rt.

    zero: "seed_floor" floors each score in proportion to its seed set and makes nodes that neither reaches neutral;
    "const_floor" floors both at 1e-12; "drop" leaves out nodes that one of them does not reach. correct=False leaves the
    seed-size correction out. normalised: the scores are of the seed-normalised kind, which needs no correction. Without a
    white or without a spam seed all trust is 0."""
    if zero not in ("seed_floor", "const_floor", "drop"):
        raise ValueError(zero)
    size = F.col("n_nodes").cast("double") * F.col("n_nodes")
    if zero == "seed_floor":
        floors = [F.lit(PHI) * (1 / F.col("n_nodes") if normalised else F.col(n) / size) for n in ("n_white", "n_spam")]
    else:
        floors = [F.lit(1e-12)] * 2
    seeded = (F.col("n_white") > 0) & (F.col("n_spam") > 0)
    rows = scores.where("white > 0 and spam > 0") if zero == "drop" else scores
    ratio = _log(F.greatest(F.col("white"), floors[0])) - _log(F.greatest(F.col("spam"), floors[1]))
    if correct and not normalised:
        ratio = ratio - (_log(F.col("n_white").cast("double")) - _log(F.col("n_spam").cast("double")))
    if base:
        ratio = ratio / math.log(base)
    rt = F.when(~seeded | ((F.col("white") == 0) & (F.col("spam") == 0)), F.lit(0.0)).otherwise(ratio)
    return rows.withColumn("rt", rt).withColumn("rt", F.when(F.abs("rt") < ZERO_EPS, F.lit(0.0)).otherwise(F.col("rt")))


def _log(x: Column) -> Column:
    return F.when(x > 0, F.ln(x))


def trust_class(rt: Column) -> Column:
    return F.when(rt > 0, "normal").when(rt < 0, "spam").otherwise("neutral")


def classify(scores: DataFrame) -> DataFrame:
    """Adds trust: negative trust is a likelihood of spam, not a verdict."""
    return scores.withColumn("trust", trust_class(F.col("rt")))
