"""The pipeline against its stages by brute force."""

import re

import pytest

import corpus_pipeline
from linkrisk.llm import quality, secret_scan
from linkrisk.llm.tokenizer import DEFAULT_TOKENIZER, open_tokenizer

from .test_operators import brute_components


def test_run(spark):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()
    model = quality.fit_quality(spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))
    of = quality.Indicators()
    good = [(r["doc_id"], r["text"] or "") for r in docs if model.score(of(r["text"] or "")) >= quality.ACCEPT]
    label, _ = brute_components(good, 5, 80, 100)
    kept = {d: t for d, t in good if label[d] == d}
    got = corpus_pipeline.run(spark, sf).collect()
    by = {}
    for r in got:
        by[r["doc_id"]] = by.get(r["doc_id"], 0) + r["length"]
    assert set(by) == set(kept) and 0 < len(kept) < len(docs)
    tok = open_tokenizer(DEFAULT_TOKENIZER)
    plain = [d for d, t in kept.items() if not re.search(r"(?i)passw|secret|token|api_?key|AKIA|[0-9a-f]{20}|[A-Za-z0-9+/_=-]{20,}", t)]
    assert len(plain) > 100
    for d in plain[:200]:
        assert by[d] == len(tok.encode(kept[d], add_special_tokens=False).ids) + 1
    bins = {}
    for r in got:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    assert all(sum(n for _, n in b) <= 4096 for b in bins.values())


def test_stages_keep_columns(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns, name
        assert stage(spark, docs.limit(0), sf).count() == 0
    redacted = secret_scan.redact_documents(docs)
    assert secret_scan.span_digests(redacted).where("n_assign + n_access + n_hex > 0").count() == 0
    assert pytest.approx(len(corpus_pipeline.STAGES)) == 4
