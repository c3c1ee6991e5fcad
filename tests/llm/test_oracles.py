"""The queries that SQL can state against their SQL twins, on given tables and on rows of every odd kind."""

import duckdb
import pytest
from pyspark.sql import functions as F

from linkrisk.llm import queries


def compared(spark, folder, name):
    c = duckdb.connect()
    for t in ("documents", "pages", "embeddings"):
        c.execute(f"create view {t} as select * from '{folder}/{t}.parquet{'' if folder.startswith('/root/testdata') else '/*.parquet'}'")
    cursor = c.execute(queries.oracle_sql()[name])
    names = [d[0] for d in cursor.description]
    df = queries.queries()[name](spark, folder)
    assert sorted(df.columns) == sorted(names)
    assert sorted((tuple(r[n] for n in names) for r in df.collect()), key=repr) == sorted(cursor.fetchall(), key=repr)


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_given_tables(spark, small, name):
    compared(spark, small, name)


@pytest.fixture(scope="module")
def odd(spark, small, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("odd"))
    texts = [None, "", " \t\n", "one", "ONE", "a b c", "A b\tC", "a b c d", "É é ﬁ", "é É ﬁ", "x\x1cy \x85 \xa0z", "w " * 5000, " ".join(f"t{i}" for i in range(100)), " ".join(f"t{i}" for i in range(112)), " ".join(f"t{i}" for i in range(140))]
    spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string").write.parquet(f"{folder}/documents.parquet")
    html = [None, "", None, "<p>", "<p>", "é\r\n\r\nWARC/1.0\r\n", "x" * 300_000, "x" * 300_000]
    spark.createDataFrame([(10 - i, f"http://h/{i}", t) for i, t in enumerate(html)], "page_id long, url string, html string").write.parquet(f"{folder}/pages.parquet")
    base = spark.read.parquet(f"{small}/embeddings.parquet").select("vec_id", F.col("embedding").cast("array<float>").alias("embedding"))
    rows = [(-1, None), (-2, [0.0] * 64), (-3, [float("nan")] * 64), (-4, [float("inf")] + [0.0] * 63), (-5, [None] + [1.0] * 63), (-6, [1.0] * 64), (-7, [2.0] * 64), (-8, [-1.0] * 64)]
    base.unionByName(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).write.parquet(f"{folder}/embeddings.parquet")
    return folder


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_odd_rows(spark, odd, name):
    compared(spark, odd, name)
