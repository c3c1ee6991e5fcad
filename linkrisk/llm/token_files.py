"""Token-id files compressed by a phrase grammar, with random access to documents and to places inside them.

A file is a Parquet table of blocks. A block holds the ids of consecutive documents: pairs of neighbouring symbols that are
frequent in it have been replaced by nonterminals, round after round until none is left (many pairs a round, never across
the end of a document), and the rules are stored with the length of their expansions. Fixed format of a block, little-endian: 4 bytes
"LRG1"; unsigned 32-bit numbers of documents, rules, symbols, the first nonterminal and the bytes per symbol (2 or 4); per
document its id (signed 64-bit), id-is-null flag (8-bit), ids (32-bit) and symbols (32-bit); per rule its left and right
symbol and the ids it expands to (32-bit each); the symbols.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkrisk.llm.common import cut, fresh_path, text_of
from linkrisk.llm.tokenizer import DEFAULT_TOKENIZER, text_encoder

MAGIC = b"LRG1"
#: Ids per block (a longer document is a block of its own); pairs a round and least count of a pair. Rounds go on until no
#: pair has that count.
BLOCK_IDS, PAIRS, LEAST = 1 << 20, 1000, 24
_BITS = 18
_SPREAD = np.uint64(0x9E3779B97F4A7C15)
_HALF = np.uint64(32)
FILE_SCHEMA = "shard int, block int, first_doc long, n_docs long, n_ids long, payload binary"


def compress(ids: np.ndarray, lengths: np.ndarray, base: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(symbols, symbols per document, rules as rows left, right): rounds of replacing frequent pairs by nonterminals from
    `base` on."""
    seq = ids.astype(np.uint32)
    starts = np.zeros(len(seq), bool)
    starts[np.cumsum(lengths)[:-1]] = True
    rules = np.zeros((0, 2), np.uint32)
    while len(seq) > LEAST:
        pair = seq[:-1].astype(np.uint64) << _HALF | seq[1:]
        spot = (pair * _SPREAD >> np.uint64(64 - _BITS)).astype(np.uint32)
        count = np.bincount(spot[~starts[1:]], minlength=1 << _BITS)
        for least in (max(LEAST, int(np.partition(count, -PAIRS)[-PAIRS])), LEAST):  # spots may hold several rare pairs alone
            at = np.flatnonzero((count >= least)[spot] & ~starts[1:])
            kinds, back, often = np.unique(pair[at], return_inverse=True, return_counts=True)
            chosen = np.flatnonzero(often >= LEAST)
            if len(chosen):
                break
        else:
            break
        chosen = chosen[np.argsort(-often[chosen], kind="stable")[:PAIRS]]
        number = np.full(len(kinds), -1, np.int64)
        number[chosen] = np.arange(len(chosen))
        hit = number[back]
        at, hit = at[hit >= 0], hit[hit >= 0]
        fresh = np.ones(len(at), bool)
        fresh[1:] = np.diff(at) > 1
        place = np.arange(len(at))
        odd = (place - np.maximum.accumulate(np.where(fresh, place, 0))) & 1
        at, hit = at[odd == 0], hit[odd == 0]  # of overlapping pairs, every other one
        used, hit = np.unique(hit, return_inverse=True)
        chosen = chosen[used]
        seq[at] = base + len(rules) + hit
        keep = np.ones(len(seq), bool)
        keep[at + 1] = False
        seq, starts = seq[keep], starts[keep]
        rules = np.vstack([rules, np.stack([(kinds[chosen] >> _HALF), kinds[chosen] & np.uint64(0xFFFFFFFF)], axis=1).astype(np.uint32)])
    ends = np.append(np.flatnonzero(starts), len(seq))
    return seq, np.diff(ends, prepend=0), rules


def expansion_lengths(rules: np.ndarray, base: int) -> np.ndarray:
    out = np.ones(len(rules), np.int64)
    for i, (a, b) in enumerate(rules.tolist()):
        out[i] = (out[a - base] if a >= base else 1) + (out[b - base] if b >= base else 1)
    return out


def write_block(doc_ids: list[int | None], lengths: list[int], ids: np.ndarray, base: int) -> bytes:
    symbols, per_doc, rules = compress(ids, np.array(lengths, np.int64), base)
    width = 2 if base + len(rules) <= 1 << 16 else 4
    head = struct.pack("<5I", len(doc_ids), len(rules), len(symbols), base, width)
    return b"".join([
        MAGIC, head,
        np.array([0 if d is None else d for d in doc_ids], "<i8").tobytes(), np.array([d is None for d in doc_ids], "u1").tobytes(),
        np.array(lengths, "<u4").tobytes(), per_doc.astype("<u4").tobytes(),
        rules.astype("<u4").tobytes(), expansion_lengths(rules, base).astype("<u4").tobytes(), symbols.astype(f"<u{width}").tobytes(),
    ])


@dataclass
class Block:
    """A block as read: any document, or any stretch of one, without expanding the rest."""

    doc_ids: list[int | None]
    lengths: np.ndarray
    symbol_starts: np.ndarray
    base: int
    sizes: np.ndarray
    symbols: np.ndarray
    phrases: np.ndarray
    phrase_starts: np.ndarray

    @classmethod
    def read(cls, data: bytes) -> Block:
        if data[:4] != MAGIC:
            raise ValueError("not a block of token ids")
        n, n_rules, n_symbols, base, width = struct.unpack_from("<5I", data, 4)
        at = 24

        def take(kind: str, count: int) -> np.ndarray:
            nonlocal at
            out = np.frombuffer(data, kind, count, at)
            at += out.nbytes
            return out

        ids, null, lengths, per_doc = take("<i8", n), take("u1", n), take("<u4", n), take("<u4", n)
        rules, sizes, symbols = take("<u4", 2 * n_rules).reshape(-1, 2), take("<u4", n_rules).astype(np.int64), take(f"<u{width}", n_symbols)
        starts = np.cumsum(sizes) - sizes
        phrases = np.empty(int(sizes.sum()), np.uint32)
        for i, pair in enumerate(rules.tolist()):  # a rule's parts have lower numbers
            p = int(starts[i])
            for s in pair:
                if s >= base:
                    q, k = int(starts[s - base]), int(sizes[s - base])
                    phrases[p : p + k] = phrases[q : q + k]
                    p += k
                else:
                    phrases[p] = s
                    p += 1
        return cls([None if z else d for d, z in zip(ids.tolist(), null.tolist(), strict=True)], lengths.astype(np.int64), np.concatenate([[0], np.cumsum(per_doc, dtype=np.int64)]), base, sizes, symbols, phrases, starts)

    def expand(self, symbols: np.ndarray) -> np.ndarray:
        symbols = symbols.astype(np.int64)
        rule = symbols - self.base
        inner = rule >= 0
        size = np.ones(len(symbols), np.int64)
        size[inner] = self.sizes[rule[inner]]
        ends = np.cumsum(size)
        out = np.repeat(symbols, size)
        long = np.flatnonzero(inner)
        if len(long):
            k = size[long]
            within = np.arange(int(k.sum())) - np.repeat(np.cumsum(k) - k, k)
            out[np.repeat(ends[long] - k, k) + within] = self.phrases[np.repeat(self.phrase_starts[rule[long]], k) + within]
        return out.astype("<u4")

    def ids(self) -> np.ndarray:
        return self.expand(self.symbols)

    def document(self, i: int, start: int = 0, stop: int | None = None) -> np.ndarray:
        """Ids start..stop of the block's i-th document: stored lengths lead to the symbols that cover them."""
        symbols = self.symbols[self.symbol_starts[i] : self.symbol_starts[i + 1]].astype(np.int64)
        stop = int(self.lengths[i]) if stop is None else stop
        size = np.where(symbols >= self.base, self.sizes[np.maximum(symbols - self.base, 0)] if len(self.sizes) else 1, 1)
        ends = np.cumsum(size)
        lo, hi = np.searchsorted(ends, start, side="right"), np.searchsorted(ends, stop, side="left") + 1
        before = int(ends[lo - 1]) if lo else 0
        return self.expand(symbols[lo:hi])[start - before : stop - before]


def write_token_files(docs: DataFrame, path: str, tokenizer: str = DEFAULT_TOKENIZER, end_id: int = 1) -> None:
    """Documents in ascending doc_id (null first; equal ids by their text) to blocks below `path`, one shard per range of
    ids. Null and empty texts are the end id alone; a document longer than a block is one of its own; repeated rows are written
    as often as they occur; an empty table gives files without blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = text_encoder(tokenizer)
        end, shard, block = np.array([end_id], "<u4").tobytes(), TaskContext.get().partitionId(), 0
        base = encoder.tok.get_vocab_size(with_added_tokens=True)
        ids, data, lengths, size = [], [], [], 0

        def flush() -> pa.RecordBatch:
            payload = write_block(ids, lengths, np.frombuffer(b"".join(data), "<u4"), base)
            row = [[shard], [block], [ids[0]], [len(ids)], [size], [payload]]
            return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(row, (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()), strict=True)], ["shard", "block", "first_doc", "n_docs", "n_ids", "payload"])

        for b in batches:
            for d, x in zip(b.column(0).to_pylist(), encoder.each(b.column(1)), strict=True):
                x += end
                if ids and size + len(x) // 4 > BLOCK_IDS:
                    yield flush()
                    ids, data, lengths, size, block = [], [], [], 0, block + 1
                ids.append(d)
                data.append(x)
                lengths.append(len(x) // 4)
                size += len(x) // 4
        if ids:
            yield flush()

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text"))
    rows = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    rows.mapInArrow(run, FILE_SCHEMA).write.option("compression", "zstd").parquet(path)


def block_starts(spark: SparkSession, path: str) -> DataFrame:
    """(shard, block, first): ids before each block, the files' index. Sums run inside the shards, then over the shards' totals,
    of which there is one a partition."""
    rows = spark.read.schema(FILE_SCHEMA).parquet(path).select("shard", "block", "n_ids")
    above = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    shards = rows.groupBy("shard").agg(F.sum("n_ids").alias("n")).select("shard", F.coalesce(F.sum("n").over(above), F.lit(0)).alias("before"))
    inside = Window.partitionBy("shard").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    blocks = rows.withColumn("within", F.coalesce(F.sum("n_ids").over(inside), F.lit(0)))
    return blocks.join(shards, "shard").select("shard", "block", (F.col("before") + F.col("within")).alias("first"))


def read_token_files(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of every document, from the files alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for shard, block, payload in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                x = Block.read(payload)
                data, ends = memoryview(x.ids().tobytes()), np.cumsum(x.lengths)
                starts = ends - x.lengths
                crc = [zlib.crc32(data[4 * s : 4 * e]) for s, e in zip(starts.tolist(), ends.tolist(), strict=True)]
                place = [pa.array(np.full(len(crc), v, np.int32)) for v in (shard, block)]
                yield pa.RecordBatch.from_arrays([*place, pa.array(x.doc_ids, pa.int64()), pa.array(starts), pa.array(x.lengths), pa.array(crc, pa.int64())], ["shard", "block", "doc_id", "within", "n_tokens", "ids_crc32"])

    docs = spark.read.schema(FILE_SCHEMA).parquet(path).select("shard", "block", "payload").mapInArrow(run, "shard int, block int, doc_id long, within long, n_tokens long, ids_crc32 long")
    index = cut(block_starts(spark, path), "block-starts")  # small files, so the planner sees their size
    return docs.join(index, ["shard", "block"]).select("doc_id", (F.col("first") + F.col("within")).alias("start"), "n_tokens", "ids_crc32")


def document_ids(spark: SparkSession, path: str, doc_id: int, start: int = 0, stop: int | None = None) -> list[int]:
    """Ids of one document, or of a stretch of it: reads the blocks whose range holds the id and expands only what is asked
    for."""
    blocks = spark.read.schema(FILE_SCHEMA).parquet(path)
    last = blocks.where(F.col("first_doc") <= doc_id).agg(F.max("first_doc")).first()[0]
    for r in [] if last is None else blocks.where(F.col("first_doc") == last).select("payload").toLocalIterator():
        x = Block.read(r["payload"])
        if doc_id in x.doc_ids:
            return x.document(x.doc_ids.index(doc_id), start, stop).tolist()
    raise KeyError(doc_id)


def round_trip(docs: DataFrame, tokenizer: str = DEFAULT_TOKENIZER) -> DataFrame:
    """Writes the files to the shared folder and reads every document back."""
    spark = docs.sparkSession
    path = fresh_path(spark, "token-files")
    write_token_files(docs, path, tokenizer)
    return read_token_files(spark, path)
