"""Phrase fingerprints: incremental parsing into dictionary phrases, and minimum-hash signatures of the phrase sets.

A text is cut into the shortest phrases that its own dictionary does not hold yet, as a compressor of the same family would
do; texts that compress well together share phrases. A phrase's hash comes from running sums over the text, so all
phrases of a text are hashed at once. The signature keeps, for each of many hash functions, the least value over the phrases,
16 bits of it; the share of equal parts estimates the Jaccard similarity of the phrase sets.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linkrisk.llm.common import free_name, text_of
from linkrisk.llm.tokenizer import texts

PARTS = 128
_CHUNK = 4096
_SEED = np.random.Generator(np.random.PCG64(20240229))
_MULT = _SEED.integers(1, 2**63, PARTS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_ADD = _SEED.integers(0, 2**63, PARTS, dtype=np.uint64)
#: An odd base and its inverse modulo 2^64.
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)


def parse(text: str, known: set[str], carry: str = "") -> tuple[list[int], str]:
    """Ends of the new phrases of a text, and what is left at its end. Adds the phrases to `known`; `carry` is the start of
    a phrase from before the text."""
    ends, phrase, add = [], carry, known.add
    for i, c in enumerate(text, 1):
        phrase += c
        if phrase not in known:
            add(phrase)
            ends.append(i)
            phrase = ""
    return ends, phrase


def _powers(n: int, base: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


class Fingerprinter:
    def __init__(self) -> None:
        self._up, self._down = _powers(1 << 12, _BASE), _powers(1 << 12, _INVERSE)

    def _grow(self, n: int) -> None:
        if n > len(self._up):
            size = 1 << (n - 1).bit_length()
            self._up, self._down = _powers(size, _BASE), _powers(size, _INVERSE)

    def hashes(self, text: str, bounds: np.ndarray) -> np.ndarray:
        """A hash of each stretch bounds[i]..bounds[i+1] of the text that depends on its characters alone."""
        if len(bounds) < 2:
            return np.zeros(0, np.uint64)
        code = np.frombuffer(text.encode("utf-32-le"), "<u4").astype(np.uint64) + np.uint64(1)
        self._grow(len(code) + 1)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(code * self._up[: len(code)], dtype=np.uint64)])
        h = (sums[bounds[1:]] - sums[bounds[:-1]]) * self._down[bounds[:-1]]
        h ^= h >> np.uint64(31)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        return h ^ (h >> np.uint64(29))

    def least(self, hashes: np.ndarray) -> np.ndarray:
        """The least value of each hash function; all ones for no phrase."""
        out = np.full(PARTS, np.iinfo(np.uint64).max, np.uint64)
        for i in range(0, len(hashes), _CHUNK):
            out = np.minimum(out, (hashes[i : i + _CHUNK, None] * _MULT + _ADD).min(axis=0))
        return out

    def with_edit(self, text: str, keep: int, tail: str) -> tuple[np.ndarray, np.ndarray]:
        """Signatures of the text and of text[:keep] + tail; the parse of the common part is shared."""
        known: set[str] = set()
        head_ends, carry = parse(text[:keep], known)
        head = self.least(self.hashes(text[:keep], np.array([0, *head_ends])))

        def finish(rest: str) -> np.ndarray:
            if not rest:
                return head
            ends, _ = parse(rest, known.copy(), carry)  # what is left at the end repeats an earlier phrase
            return np.minimum(head, self.least(self.hashes(carry + rest, np.array([0, *(len(carry) + e for e in ends)]))))

        return finish(text[keep:]), finish(tail)

    def signature(self, text: str) -> np.ndarray:
        return self.with_edit(text, len(text), "")[0]


def spelled(signature: np.ndarray) -> str:
    """Four hexadecimal digits for each part."""
    return (signature >> np.uint64(48)).astype(">u2").tobytes().hex()


def likeness(a: str, b: str) -> float:
    """Share of equal parts of two fingerprints."""
    return float((np.frombuffer(bytes.fromhex(a), ">u2") == np.frombuffer(bytes.fromhex(b), ">u2")).mean())


def fingerprint_documents(docs: DataFrame) -> DataFrame:
    """(doc_id, n_chars, fingerprint) of every whole text; null counts as empty, and empty texts are all alike."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = Fingerprinter()
        for b in batches:
            t = [x or "" for x in texts(b.column(1))]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(map(len, t), pa.int64()), pa.array([spelled(f.signature(x)) for x in t], pa.string())], ["doc_id", "n_chars", "fingerprint"])

    return docs.select(F.col("doc_id").cast("long"), text_of().alias("text")).mapInArrow(run, "doc_id long, n_chars long, fingerprint string")


def _range_of(value: Column, bounds: list[int]) -> Column:
    """Number of the range that holds a value; two short searches, also for very many bounds."""
    side = max(1, int(len(bounds) ** 0.5))
    rows = [bounds[i : i + side] for i in range(0, len(bounds), side)]
    if not rows:
        return F.lit(0)
    heads = F.array(*[F.lit(r[0]) for r in rows])
    table = F.array(*[F.array(*map(F.lit, r)) for r in rows])
    row = F.size(F.filter(heads, lambda h: h <= value))
    fine = F.size(F.filter(F.element_at(table, row), lambda h: h <= value))
    return F.when(row == 0, F.lit(0)).otherwise((row - 1) * side + fine)


def by_neighbour(docs: DataFrame) -> DataFrame:
    """(range_no, guest, doc_id, text) such that after every document of a range its successor by doc_id follows, sorted and
    in the same partition: ranges of ids, and the first document of each range as a guest of the range before."""
    spark = docs.sparkSession
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"))
    n = 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    found = ids.agg(F.percentile_approx("doc_id", F.array(*[F.lit(i / n) for i in range(1, n)]), F.lit(20 * n)).alias("q"), F.min("doc_id").alias("first")).first()
    bounds = sorted(set(found["q"] or ()))
    ranged = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).withColumn("range_no", _range_of(F.col("doc_id"), bounds))
    firsts = {r["range_no"]: r["first"] for r in ranged.groupBy("range_no").agg(F.min("doc_id").alias("first")).collect()}  # one row per range
    order = sorted(firsts)
    before = {firsts[r]: order[i - 1] for i, r in enumerate(order)}  # the first of all goes behind the last
    host = F.create_map(*[F.lit(x) for kv in before.items() for x in kv])[F.col("doc_id")] if before else F.lit(None)
    copies = F.when(host.isNull(), F.array(F.struct(F.col("range_no").alias("range_no"), F.lit(0).alias("guest")))).otherwise(F.array(F.struct(F.col("range_no").alias("range_no"), F.lit(0).alias("guest")), F.struct(host.alias("range_no"), F.lit(1).alias("guest"))))
    copy = free_name(docs, "copy")
    spread = ranged.withColumn(copy, F.explode(copies)).select(F.col(f"{copy}.range_no").alias("range_no"), F.col(f"{copy}.guest").alias("guest"), "doc_id", "text")
    return spread.repartition("range_no").sortWithinPartitions("range_no", "guest", "doc_id", "text")


def compare_with_edits(docs: DataFrame) -> DataFrame:
    """(doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next).

    The edited text ends in the start of the next document by doc_id (equal ids: by text; the last one's next is the first; a
    lone document is its own next) in place of its last quarter. Rows with a null doc_id have no place in the order: they come
    back with their fingerprint and nulls for what needs a next document. A text of any length is parsed whole; time and
    memory grow with its length."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = Fingerprinter()
        names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
        held: tuple | None = None  # (range, id, text) whose next is not known yet
        out: list[tuple] = []

        def emit() -> pa.RecordBatch:
            cols = list(zip(*out, strict=True)) if out else [[] for _ in names]
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64())
            out_batch = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names)
            out.clear()
            return out_batch

        waiting: tuple | None = None  # (id, n, sha, own, edited) whose next has no fingerprint yet
        for b in batches:
            ranges, guests, ids = (b.column(i).to_pylist() for i in range(3))
            for r, guest, d, text in zip(ranges, guests, ids, texts(b.column(3)), strict=True):
                if held is not None and held[0] == r:
                    if held[3]:
                        continue  # more copies of the guest's id
                    keep = len(held[2]) - len(held[2]) // 4
                    tail = text[: len(held[2]) // 4]
                    mine, changed = f.with_edit(held[2], keep, tail)
                    own, edited = spelled(mine), spelled(changed)
                    if waiting is not None:
                        out.append((*waiting, likeness(waiting[3], waiting[4]), likeness(waiting[3], own)))
                    waiting = (held[1], len(held[2]), hashlib.sha256((held[2][:keep] + tail).encode()).hexdigest(), own, edited)
                    if guest:
                        out.append((*waiting, likeness(own, edited), likeness(own, spelled(f.signature(text)))))
                        waiting = None
                held = (r, d, text, guest)
            if len(out) >= 1000:
                yield emit()
        yield emit()

    ordered = by_neighbour(docs.where(F.col("doc_id").isNotNull())).mapInArrow(run, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
    return ordered.unionByName(fingerprint_documents(docs.where(F.col("doc_id").isNull())), allowMissingColumns=True).select(*ordered.columns)
