"""Exact token-length histogram; its suffix sums answer every question about totals and context limits."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linkrisk.llm.common import cut, text_of
from linkrisk.llm.tokenizer import DEFAULT_TOKENIZER, text_encoder

#: Lengths per block of the two-level running sums.
BLOCK = 1024


def encoded_lengths(docs: DataFrame, tokenizer: str = DEFAULT_TOKENIZER) -> DataFrame:
    """(n_tokens) of every document; a null or empty text has 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = text_encoder(tokenizer)
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array(encode.lengths(b.column(0)), pa.int64())], ["n_tokens"])

    return docs.select(text_of().alias("text")).mapInArrow(run, "n_tokens long")


def length_histogram(docs: DataFrame, tokenizer: str = DEFAULT_TOKENIZER) -> DataFrame:
    """(n_tokens, n_docs): one row per length that occurs. An empty table gives no rows; repeated rows count as often as they
    occur, whatever their ids (null ones too); a text of any length is encoded whole. The histogram is written, so what is
    computed from it never encodes again."""
    return cut(encoded_lengths(docs, tokenizer).groupBy("n_tokens").agg(F.count("*").alias("n_docs")), "length-histogram")


def with_suffix_sums(hist: DataFrame) -> DataFrame:
    """For each length L that occurs: documents and tokens of length >= L (suffix sums), all documents' tokens when each is
    cut to L (truncated_tokens), and the share of documents of length <= L. Sums run inside blocks of lengths, then over the
    few block totals, so no task holds the whole histogram."""
    h = hist.withColumn("block", F.floor(F.col("n_tokens") / BLOCK)).withColumn("tokens", F.col("n_tokens") * F.col("n_docs"))
    down = Window.orderBy(F.desc("block")).rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy()
    blocks = h.groupBy("block").agg(F.sum("n_docs").alias("bd"), F.sum("tokens").alias("bt"))
    blocks = blocks.select(
        "block",
        F.coalesce(F.sum("bd").over(down), F.lit(0)).alias("docs_above"),
        F.coalesce(F.sum("bt").over(down), F.lit(0)).alias("tokens_above"),
        F.sum("bd").over(whole).alias("all_docs"),
        F.sum("bt").over(whole).alias("all_tokens"),
    )
    inside = Window.partitionBy("block").orderBy(F.desc("n_tokens")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    s = h.withColumn("d", F.sum("n_docs").over(inside)).withColumn("t", F.sum("tokens").over(inside)).join(blocks, "block")
    docs_from, tokens_from = F.col("docs_above") + F.col("d"), F.col("tokens_above") + F.col("t")
    return s.select(
        "n_tokens",
        "n_docs",
        docs_from.alias("docs_at_least"),
        tokens_from.alias("tokens_at_least"),
        (F.col("all_tokens") - tokens_from + F.col("n_tokens") * docs_from).alias("truncated_tokens"),
        ((F.col("all_docs") - docs_from + F.col("n_docs")) / F.col("all_docs")).alias("share_up_to"),
    )


def at_limits(sums: DataFrame, limits: Iterable[int]) -> DataFrame:
    """Totals for any context limits, from the suffix sums alone: (context_limit, docs_over, truncated_tokens). One pass over
    the histogram holds every limit's two sums."""
    zero = F.lit(0).cast("long")
    wanted = sorted({int(x) for x in limits})
    over = [F.sum(F.when(F.col("n_tokens") > x, F.col("n_docs")).otherwise(0)).alias(f"over_{i}") for i, x in enumerate(wanted)]
    kept = [F.sum(F.least(F.col("n_tokens"), F.lit(x)) * F.col("n_docs")).alias(f"kept_{i}") for i, x in enumerate(wanted)]
    rows = [F.struct(F.lit(x).cast("long").alias("context_limit"), F.coalesce(f"over_{i}", zero).alias("docs_over"), F.coalesce(f"kept_{i}", zero).alias("truncated_tokens")) for i, x in enumerate(wanted)]
    return sums.agg(*over, *kept).select(F.inline(F.array(*rows)))


def quantiles(sums: DataFrame, shares: Iterable[float]) -> DataFrame:
    """(share, n_tokens): the least length that at least this share of documents does not exceed."""
    q = sums.sparkSession.createDataFrame([(float(x),) for x in shares], "share double")
    return sums.join(F.broadcast(q), F.col("share_up_to") >= F.col("share")).groupBy("share").agg(F.min("n_tokens").alias("n_tokens"))
