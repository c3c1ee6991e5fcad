"""What Python workers hold, during a task and after it."""

import re
import sys
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from linkrisk.llm import ngram_join, packing


def own_mb():
    return int(re.search(r"\nPss_Anon:\s+(\d+)", Path("/proc/self/smaps_rollup").read_text())[1]) / 1024


@pytest.mark.skipif(not Path("/proc/self/smaps_rollup").exists(), reason="memory can't be read here")
def test_workers_give_memory_back(spark, monkeypatch):
    df = spark.createDataFrame([(1, "x")], "doc_id long, text string")
    tasks = []
    monkeypatch.setattr(type(df), "mapInArrow", lambda self, f, *a, **k: tasks.append(f) or self)
    packing.token_pieces(df, 4096)
    ngram_join.document_sets(df, 5)
    words = np.array([f"word{i}" for i in range(3000)])
    rng = np.random.default_rng(1)
    text = [" ".join(words[rng.integers(0, 3000, 2000)]) for _ in range(1000)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(1000)), pa.array(text)], ["doc_id", "text"])
    assert sum(b.num_rows for b in tasks[0](iter([batch.slice(0, 50)]))) >= 50  # loads the tokenizer and all words
    before = own_mb()
    assert sum(b.num_rows for b in tasks[0](iter([batch]))) >= 1000
    assert own_mb() - before < 10
    assert sum(b.num_rows for b in tasks[1](iter([batch]))) == 1000
    assert "_linkrisk_worker_memo" not in sys.modules


def test_batches_are_bounded_in_bytes(spark):
    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([b.nbytes])], ["n", "bytes"])

    ngram_join.document_sets(spark.createDataFrame([(1, "x")], "doc_id long, text string"), 5)
    rows = spark.range(0, 3000, 1, 1).select("id", F.repeat(F.lit("x"), 10_000).alias("text"))
    got = rows.mapInArrow(sizes, "n long, bytes long").collect()
    assert sum(r["n"] for r in got) == 3000 and max(r["bytes"] for r in got) < 10_000_000
