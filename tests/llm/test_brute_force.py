"""Fingerprints and the quality model against slow versions written from their definitions, in plain Python numbers."""

import hashlib
import math
import random

import numpy as np
import pytest

from linkrisk.llm import lz_fingerprint, quality
from linkrisk.llm.common import table
from linkrisk.llm.queries import op3_quality_classifier, op4_document_fingerprints

WORD = 1 << 64


def phrases(text):
    """The shortest pieces that differ from all before; a rest that repeats one is none."""
    found, start = set(), 0
    for end in range(1, len(text) + 1):
        if text[start:end] not in found:
            found.add(text[start:end])
            start = end
    return found


def hashed(phrase):
    h = sum((ord(c) + 1) * pow(lz_fingerprint._BASE, i, WORD) for i, c in enumerate(phrase)) % WORD
    h ^= h >> 31
    h = h * 0xBF58476D1CE4E5B9 % WORD
    return h ^ (h >> 29)


def fingerprint(text):
    hashes = [hashed(p) for p in phrases(text)]
    pairs = list(zip(map(int, lz_fingerprint._MULT), map(int, lz_fingerprint._ADD), strict=True))
    return "".join(f"{min(((h * m + a) % WORD for h in hashes), default=WORD - 1) >> 48:04x}" for m, a in pairs)


def alike(a, b):
    parts = [(a[i : i + 4], b[i : i + 4]) for i in range(0, len(a), 4)]
    return sum(x == y for x, y in parts) / len(parts)


def test_fingerprints_by_definition(spark, tmp_path):
    rng = random.Random(5)
    texts = [None, "", "a", "aaaaaaaaaaaa", "é😀x" * 40, "abab" * 30, *("".join(rng.choices("abcde 😀é", k=rng.randrange(1, 400))) for _ in range(12))]
    texts.append(texts[-1][:-3] + "xyz")
    rng.shuffle(texts)
    spark.createDataFrame([(3 * i, t) for i, t in enumerate(texts)], "doc_id long, text string").repartition(3).write.parquet(f"{tmp_path}/documents.parquet")
    texts = [t or "" for t in texts]
    want = {}
    for i, t in enumerate(texts):
        after = texts[(i + 1) % len(texts)]
        edited = t[: len(t) - len(t) // 4] + after[: len(t) // 4]
        prints = [fingerprint(x) for x in (t, edited, after)]
        want[3 * i] = (len(t), hashlib.sha256(edited.encode()).hexdigest(), prints[0], prints[1], alike(*prints[:2]), alike(prints[0], prints[2]))
    got = op4_document_fingerprints(spark, str(tmp_path)).select("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next").collect()
    assert {r[0]: tuple(r[1:]) for r in got} == want and len(got) == len(want)


def ratios(rows, y):
    """log of the smoothed share of each indicator that occurs, and of all others together, by class."""
    seen, out = set().union(*map(set, rows)), {}
    n, most = quality.SMOOTHING, 1 << quality.BITS
    total = {c: most * n + sum(len(r) for r, k in zip(rows, y, strict=True) if k == c) for c in (1, -1)}
    for f in seen:
        p, q = ((n + sum(f in r for r, k in zip(rows, y, strict=True) if k == c)) / total[c] for c in (1, -1))
        out[f] = math.log(p / q)
    return out, math.log((n / total[1]) / (n / total[-1]))


@pytest.fixture(scope="module")
def sample():
    rng = np.random.default_rng(3)
    y = np.where(np.arange(60) % 3 == 0, 1.0, -1.0)
    return [np.unique(rng.integers(0, 60, 12) + (20 if c > 0 else 0)).astype(np.int32) * 977 for c in y], y


def test_log_count_ratios(sample):
    rows, y = sample
    want, rest = ratios([set(r.tolist()) for r in rows], y.tolist())
    got = quality.log_count_ratios(rows, y)
    assert max(abs(got[f] - v) for f, v in want.items()) < 1e-9
    others = np.setdiff1d(np.arange(len(got)), list(want))
    assert np.allclose(got[others], rest, atol=1e-9)


def test_dual_descent_reaches_the_optimum(sample):
    """The primal value of the result equals the dual optimum that projected gradient steps on the whole dual find."""
    rows, y = sample
    scale = quality.log_count_ratios(rows, y)
    weight = np.where(y > 0, 1.5, 0.75)
    dense = np.zeros((len(rows), 1 + 977 * 90))
    for i, r in enumerate(rows):
        dense[i, r] = scale[r] / math.sqrt(sum(scale[f] ** 2 for f in r))
    dense[:, -1] = 1.0  # the bias is one more input
    gram = (dense @ dense.T) * np.outer(y, y)
    alpha, step = np.zeros(len(y)), 1 / np.linalg.eigvalsh(gram)[-1]
    for _ in range(60_000):
        alpha = np.clip(alpha - step * (gram @ alpha - 1), 0, quality.COST * weight)
    best = alpha.sum() - 0.5 * alpha @ gram @ alpha
    w, bias = quality.dual_descent(rows, scale, y, weight)
    margins = np.array([w[r] @ dense[i, r] + bias for i, r in enumerate(rows)])
    value = 0.5 * (w @ w + bias * bias) + quality.COST * (weight * np.maximum(0, 1 - y * margins)).sum()
    assert best <= value + 1e-6 and value - best < 0.02 * best


def test_sigmoid_is_the_least_loss():
    rng = np.random.default_rng(9)
    y = np.where(rng.random(300) < 0.4, 1.0, -1.0)
    margins, weight = 0.8 * y + rng.normal(0, 1, 300), np.where(y > 0, 0.7, 1.3)
    a, b = quality.sigmoid_of(margins, y, weight)
    pos, neg = weight[y > 0].sum(), weight[y < 0].sum()
    target = np.where(y > 0, (pos + 1) / (pos + 2), 1 / (neg + 2))

    def loss(a, b):
        p = 1 / (1 + np.exp(-(a * margins + b)))
        return -(weight * (target * np.log(p) + (1 - target) * np.log(1 - p))).sum()

    at = loss(a, b)
    assert all(at < loss(a + d, b + e) for d in (-0.01, 0, 0.01) for e in (-0.01, 0, 0.01) if d or e)


def test_scores_by_definition(spark, small):
    """The model is refitted outside Spark, on the labelled rows that are not held out, and every score recomputed by sums."""
    import zlib

    texts = {r["doc_id"]: r["text"] or "" for r in table(spark, small, "documents").collect()}
    held = {d: zlib.crc32(str(d).encode()) % 5 == 0 for d in texts}
    labels = sorted({(r["doc_id"], r["quality"]) for r in table(spark, small, "labels").collect() if r["quality"] in (0, 1) and not zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0})
    of = quality.Indicators()
    known = [(of(texts[d]), c) for d, c in labels if d in texts]
    share = sum(c for _, c in labels) / len(labels)
    model = quality.fit([r for r, _ in known], np.array([c for _, c in known]), (1 - share, share))
    got = {r["doc_id"]: r for r in op3_quality_classifier(spark, small).collect()}
    assert set(got) == set(texts)
    for d, t in texts.items():
        row = of(t).tolist()
        norm = math.sqrt(sum(float(model.scale[f]) ** 2 for f in row))
        margin = sum(float(model.weights[f]) for f in row) / max(norm, 1e-12) + model.bias
        score = 1 / (1 + math.exp(-(model.a * margin + model.b)))
        assert got[d]["held_out"] == held[d] and abs(got[d]["score"] - score) < 1e-3
        assert got[d]["predicted"] == int(got[d]["score"] >= 0.3)
