"""Byte-pair encoding by a segment tree over the ranks of adjacent pairs, and decoding.

The tree's root holds the lowest rank and, among equals, the leftmost place; a merge changes at most three leaves, each
with a logarithmic update, until no pair in the table is left. White space separates chunks; a chunk's ids do not depend on
its neighbours, so they are kept in a bounded memo of the worker.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkrisk.llm.common import text_of, worker_memo
from linkrisk.llm.tokenizer import DEFAULT_TOKENIZER, MEMO_BYTES, ChunkMemo, chunks, common_pieces, drops_space, open_tokenizer, packed, resolve, texts

_NONE = 1 << 62
_PLACE = 32


class PairTree:
    """Minimum of (rank, place) over the pairs of a word's symbols."""

    __slots__ = ("size", "tree")

    def __init__(self, leaves: list[int]):
        size = 1
        while size < len(leaves):
            size *= 2
        tree = [_NONE] * size + leaves + [_NONE] * (size - len(leaves))
        for i in range(size - 1, 0, -1):
            a, b = tree[2 * i], tree[2 * i + 1]
            tree[i] = a if a < b else b
        self.size, self.tree = size, tree

    def put(self, at: int, value: int) -> None:
        tree, i = self.tree, self.size + at
        tree[i] = value
        while i > 1:
            other = tree[i ^ 1]
            if other < value:
                value = other
            i >>= 1
            if tree[i] == value:
                return
            tree[i] = value


class Codec:
    def __init__(self, name: str = DEFAULT_TOKENIZER):
        with open(resolve(name), encoding="utf-8") as f:
            spec = json.load(f)
        if not drops_space(name):
            raise ValueError(f"{name}: only tokenizers that drop white space are encoded here")
        model = spec["model"]
        vocab = model["vocab"]
        self.tok = open_tokenizer(name)
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.end = model["end_of_word_suffix"] or ""
        self.ids = vocab
        self.ranks = {}
        for rank, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.ranks[vocab[a] << _PLACE | vocab[b]] = (rank, vocab[a + b])
        names: dict[int, str] = {i: t for t, i in vocab.items()} | {i: t for t, i in self.special.items()}
        self.names = [names.get(i, "").encode() for i in range(max(names) + 1)]
        self.normalise, self.split = self.tok.normalizer.normalize_str, self.tok.pre_tokenizer.pre_tokenize_str
        self.words = ChunkMemo(self._word)
        self.memo = ChunkMemo(self._chunk, MEMO_BYTES)

    def merge(self, word: str) -> list[int]:
        """Ids of one pre-token, given in the alphabet of byte letters."""
        ids, end = self.ids, self.end
        sym = [i for c in word[:-1] if (i := ids.get(c)) is not None]
        if (last := ids.get(word[-1] + end)) is not None:
            sym.append(last)
        n = len(sym)
        if n < 2:
            return sym
        get = self.ranks.get
        leaves = [((r[0] << _PLACE | i) if (r := get(sym[i] << _PLACE | sym[i + 1])) else _NONE) for i in range(n - 1)]
        tree = PairTree(leaves)
        top, put = tree.tree, tree.put
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        while (best := top[1]) != _NONE:
            i = best & 0xFFFFFFFF
            j = after[i]
            sym[i] = get(sym[i] << _PLACE | sym[j])[1]
            sym[j] = -1
            k = after[i] = after[j]
            if j < n - 1:
                put(j, _NONE)
            if k < n:
                before[k] = i
                put(i, (r[0] << _PLACE | i) if (r := get(sym[i] << _PLACE | sym[k])) else _NONE)
            else:
                put(i, _NONE)
            h = before[i]
            if h >= 0:
                put(h, (r[0] << _PLACE | h) if (r := get(sym[h] << _PLACE | sym[i])) else _NONE)
        return [s for s in sym if s >= 0]

    def _word(self, word: str) -> bytes:
        return packed(self.merge(word))

    def _plain(self, part: str) -> bytes:
        words = self.words
        if not part:
            return b""
        pieces = common_pieces(part)
        return b"".join([words[w] for w in pieces] if pieces is not None else [words[w] for w, _ in self.split(self.normalise(part))])

    def _chunk(self, chunk: str) -> bytes:
        if "<|" not in chunk:
            return self._plain(chunk)
        out, at = [], 0
        while at < len(chunk):
            found = min(((p, -len(s), s) for s in self.special if (p := chunk.find(s, at)) >= 0), default=None)
            if found is None:
                break
            out += [self._plain(chunk[at : found[0]]), np.array([self.special[found[2]]], "<u4").tobytes()]
            at = found[0] + len(found[2])
        return b"".join([*out, self._plain(chunk[at:])])

    def encode(self, text: str | None) -> bytes:
        """Ids as little-endian unsigned 32-bit integers; null and empty texts have none."""
        return b"".join(map(self.memo.__getitem__, chunks(text))) if text else b""

    def decode(self, ids: bytes) -> bytes:
        """UTF-8 of the tokens, joined by one space as the library does for a file without decoder."""
        return b" ".join(map(self.names.__getitem__, np.frombuffer(ids, "<u4").tolist()))


def codec(name: str = DEFAULT_TOKENIZER) -> Codec:
    return worker_memo(("codec", name), lambda: Codec(name))


def encode_documents(docs: DataFrame, tokenizer: str = DEFAULT_TOKENIZER) -> DataFrame:
    """(doc_id, ids): every whole text's ids, as an array. Null and empty texts have an empty array; repeated rows stay."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = codec(tokenizer).encode
        for b in batches:
            ids = [np.frombuffer(encode(t), "<u4").astype("<i4") for t in texts(b.column(1))]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long"), text_of().alias("text")).mapInArrow(run, "doc_id long, ids array<int>")


def decode_documents(encoded: DataFrame, tokenizer: str = DEFAULT_TOKENIZER) -> DataFrame:
    """(doc_id, text) from (doc_id, ids)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decode = codec(tokenizer).decode
        for b in batches:
            out = [decode(np.array(x.as_py() or [], "<u4").tobytes()).decode() for x in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def round_trip_digests(docs: DataFrame, tokenizer: str = DEFAULT_TOKENIZER) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256): encoding and decoding in one pass, so no array leaves the worker."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(tokenizer)
        for b in batches:
            n, of_ids, of_text = [], [], []
            for t in texts(b.column(1)):
                ids = c.encode(t)
                n.append(len(ids) // 4)
                of_ids.append(hashlib.sha256(ids).hexdigest())
                of_text.append(hashlib.sha256(c.decode(ids)).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(of_ids), pa.array(of_text)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col("doc_id").cast("long"), text_of().alias("text")).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
