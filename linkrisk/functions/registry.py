"""SQL functions, vectorised UDFs and a table function of the methods."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, StringType, StructField, StructType

SQL = {
    "relative_trust": ("white DOUBLE, spam DOUBLE, delta DOUBLE", "DOUBLE", "CASE WHEN white > 0 AND spam > 0 THEN ln(white) - ln(spam) - delta ELSE 0 END"),
    "trust_class": ("rt DOUBLE", "STRING", "CASE WHEN rt > 0 THEN 'normal' WHEN rt < 0 THEN 'spam' ELSE 'neutral' END"),
    "f_measure": ("tp DOUBLE, fp DOUBLE, fn DOUBLE", "DOUBLE", "coalesce(try_divide(2 * tp, 2 * tp + fp + fn), 0)"),
    "url_host": ("url STRING", "STRING", "lower(regexp_extract(url, '^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)', 1))"),
}


@F.pandas_udf(DoubleType())
def pa_margin(w: pd.Series, x: pd.Series) -> pd.Series:
    """Inner products of weights and features."""
    return pd.Series([float(np.dot(a, b)) for a, b in zip(w, x, strict=True)])


@F.pandas_udf(DoubleType())
def auc(score: pd.Series, y: pd.Series) -> float:
    """Area under the ROC curve of one group; ties count half, one class alone gives 0.5."""
    pos = (y > 0).to_numpy()
    n = int(pos.sum())
    if n in (0, len(y)):
        return 0.5
    return float((score.rank().to_numpy()[pos].sum() - n * (n + 1) / 2) / (n * (len(y) - n)))


@F.udtf(returnType=StructType([StructField("position", IntegerType()), StructField("target", StringType())]))
class LinkExtract:
    """Link targets of a page's markup, in order."""

    def eval(self, html: str) -> Iterator[tuple[int, str]]:
        yield from enumerate(re.findall(r'href="([^"]*)"', html or ""))


def register(spark: SparkSession) -> None:
    """Makes all of them callable from SQL in this session."""
    for name, (args, kind, body) in SQL.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    spark.udf.register("pa_margin", pa_margin)
    spark.udf.register("auc", auc)
    spark.udtf.register("link_extract", LinkExtract)
