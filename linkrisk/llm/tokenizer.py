"""Token ids of whole texts by the tokenizers library, with a bounded memo of whitespace-separated chunks.

A tokenizer whose pre-tokenizer throws white space away gives a text the ids of its chunks, one after another, so each
distinct chunk is encoded once per worker as long as the memo has room; later ones go straight to the library. Any other
tokenizer file is applied to whole texts.
"""

from __future__ import annotations

import json
import os
import re
import struct
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from linkrisk.llm.common import worker_memo

DEFAULT_TOKENIZER = "word_bpe_49k.json"
#: Bytes of chunks and pre-tokens, with their ids, kept per worker, and the longest kept.
MEMO_BYTES, MEMO_CHARS = 60_000_000, 40
#: What an entry takes beside its characters and ids: two object headers and a slot of the table.
ENTRY_BYTES = 190
#: Bytes of text that are split into chunks at once.
PART_BYTES = 8_000_000
#: What the word tokenizer's file names as its steps.
_STEPS = ["NFC", "Replace", "Lowercase"]
_PIECES = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: Chunks of these characters alone (all composed, each with one lower-case form) are split here, others by the library.
_COMMON = re.compile("[!-~À-ÖØ-öø-ÿ]+")
_COMMON_PIECES = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^\sa-z0-9ß-öø-ÿ]+")
#: str.split() also splits at these, which are no white space to the tokenizer.
_ODD_SPACE = re.compile("[\x1c-\x1f]")
_PLAIN_SPACE = re.compile("[ \t\n\r\x0b\x0c]+")


def resolve(name: str) -> str:
    """A path as given, or the place on this machine of a file of the public tokenizers."""
    if os.path.isabs(name):
        return name
    from linkrisk import _tokenizer_assets

    return _tokenizer_assets.path(name)


def open_tokenizer(name: str):
    from tokenizers import Tokenizer

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    tok = Tokenizer.from_file(resolve(name))
    tok.no_truncation()
    tok.no_padding()
    return tok


def drops_space(name: str) -> bool:
    """Whether the file's steps are those for which encoding chunk by chunk is exact."""
    with open(resolve(name), encoding="utf-8") as f:
        spec = json.load(f)
    norm = (spec.get("normalizer") or {}).get("normalizers") or []
    pre = (spec.get("pre_tokenizer") or {}).get("pretokenizers") or []
    split = pre[0] if pre else {}
    added = [t for t in spec.get("added_tokens", []) if t["lstrip"] or t["rstrip"] or t["single_word"] or t["normalized"] or re.search(r"\s", t["content"])]
    return [n["type"] for n in norm] == _STEPS and split.get("pattern", {}).get("Regex") == _PIECES and split.get("behavior") == "Removed" and bool(split.get("invert")) and not added


def chunks(text: str) -> list[str]:
    return [c for c in _PLAIN_SPACE.split(text) if c] if _ODD_SPACE.search(text) else text.split()


def byte_letters() -> dict[int, str]:
    """The byte-level alphabet: printable Latin-1 bytes stand for themselves, the others for letters from U+0100 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    others = [b for b in range(256) if b not in plain]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(others)}


_LETTERS = byte_letters()
_AS_BYTES = {c: "".join(_LETTERS[b] for b in chr(c).encode()) for c in range(0xC0, 0x100)}


def common_pieces(chunk: str) -> list[str] | None:
    """The pre-tokens of a chunk in byte letters; None if the library has to find them."""
    if _COMMON.fullmatch(chunk) is None or "<|" in chunk:
        return None
    low = chunk.lower()
    pieces = _COMMON_PIECES.findall(low)
    return pieces if low.isascii() else [p.translate(_AS_BYTES) for p in pieces]


class ChunkMemo(dict):
    """chunk -> value; misses are computed, and stored while there is room for their bytes."""

    def __init__(self, compute: Callable[[str], bytes], room: int = MEMO_BYTES, chars: int = MEMO_CHARS):
        super().__init__()
        self._compute, self._room, self._chars = compute, room, chars

    def __missing__(self, chunk: str) -> bytes:
        value = self._compute(chunk)
        if self._room > 0 and len(chunk) <= self._chars:
            self[chunk] = value
            self._room -= ENTRY_BYTES + len(chunk) + len(value)
        return value


def packed(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


class TextEncoder:
    """text -> ids as little-endian unsigned 32-bit integers."""

    def __init__(self, name: str = DEFAULT_TOKENIZER):
        self.tok = open_tokenizer(name)
        self.model = self.tok.model
        self.by_chunk = drops_space(name)
        self.memo = ChunkMemo(self._chunk)

    def _piece(self, piece: str) -> bytes:
        return packed([t.id for t in self.model.tokenize(piece)])

    def _chunk(self, chunk: str) -> bytes:
        if len(chunk) <= MEMO_CHARS:
            if chunk.isascii():
                if chunk.isalpha():  # one pre-token, whose ids small letters decide
                    low = chunk.lower()
                    return self._piece(chunk) if low == chunk else self.memo[low]
                if chunk.isprintable() and "<|" not in chunk:
                    pieces = _COMMON_PIECES.findall(chunk.lower())
                    if len(pieces) == 1:
                        return self._piece(pieces[0])
                    return b"".join([self.memo[p] for p in pieces])  # a pre-token in ASCII is a chunk of itself
            elif (pieces := common_pieces(chunk)) is not None:
                return b"".join([self.memo[p] if p.isascii() else self._piece(p) for p in pieces])
        return np.array(self.tok.encode(chunk, add_special_tokens=False).ids, "<u4").tobytes()

    def __call__(self, text: str | None) -> bytes:
        if not text:
            return b""
        if self.by_chunk:
            return b"".join(map(self.memo.__getitem__, chunks(text)))
        return np.array(self.tok.encode(text, add_special_tokens=False).ids, "<u4").tobytes()


    def _words(self, column: pa.Array) -> tuple[np.ndarray, list[bytes], np.ndarray]:
        """Of a column: for each chunk the number of its kind, each kind's ids, and where each text's chunks begin and end."""
        split = pc.ascii_split_whitespace(column)
        kinds = split.flatten().dictionary_encode()
        offsets = split.offsets.to_numpy()
        return kinds.indices.to_numpy(zero_copy_only=False), list(map(self.memo.__getitem__, kinds.dictionary.to_pylist())), offsets - offsets[0]

    def lengths(self, column: pa.Array) -> np.ndarray:
        """Number of ids of every text of a column without nulls."""
        if not self.by_chunk:
            return np.array([len(self(t)) // 4 for t in texts(column)], np.int64)
        out = [np.zeros(0, np.int64)]
        for part in slices(column):
            kind, values, offsets = self._words(part)
            ends = np.concatenate([[0], np.cumsum(np.fromiter(map(len, values), np.int64, len(values))[kind] >> 2)])
            out.append(np.diff(ends[offsets]))
        return np.concatenate(out)

    def each(self, column: pa.Array) -> Iterator[bytes]:
        """Ids of every text of a column without nulls: equal chunks are looked up once for many texts."""
        if not self.by_chunk:
            yield from map(self, texts(column))
            return
        for part in slices(column):
            kind, values, offsets = self._words(part)
            size = np.fromiter(map(len, values), np.int64, len(values)) >> 2
            pool, first = np.frombuffer(b"".join(values), "<u4"), np.cumsum(size) - size
            size = size[kind]
            ends = np.cumsum(size)
            place = np.repeat((first[kind] - (ends - size)).astype(np.int32), size)
            place += np.arange(len(place), dtype=np.int32)
            ids, cuts = pool[place], np.concatenate([[0], ends])[offsets]
            del place, size, ends, kind, values
            for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                yield ids[a:b].tobytes()


def slices(column: pa.Array) -> Iterator[pa.Array]:
    """The column in parts of a bounded number of bytes, a longer text alone."""
    size = np.cumsum(pc.binary_length(column).to_numpy(zero_copy_only=False))
    at = 0
    while at < len(column):
        upto = max(at + 1, int(np.searchsorted(size, (size[at - 1] if at else 0) + PART_BYTES, side="right")))
        yield column.slice(at, upto - at)
        at = upto


def text_encoder(name: str = DEFAULT_TOKENIZER) -> TextEncoder:
    return worker_memo(("text_encoder", name), lambda: TextEncoder(name))


def texts(column) -> Iterable[str | None]:
    """The values of an Arrow string column one at a time, without a list of them all."""
    for value in column:
        yield value.as_py()
