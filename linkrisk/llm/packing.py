"""Best-fit packing of token pieces into fixed-length sequences by linear grouping.

The plan needs only the histogram of piece lengths, which never has more rows than a sequence has places: large lengths are
rounded up to the longest of their group (groups of equal cardinality), a linear program over configurations of the few
rounded sizes is solved by column generation, real lengths take the places of the rounded ones, and everything left is
put in by best fit, longest first. Sequences that look alike are planned together, so the plan's size follows the number of
different lengths and not the number of documents. Documents then find their place by their rank among equal lengths.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linkrisk.llm.common import cut, map_bounded, text_of
from linkrisk.llm.tokenizer import DEFAULT_TOKENIZER, text_encoder

#: A length above 1/8 of a sequence is large. Group counts to try (of fewer pieces each is a group): the plan with the fewest
#: sequences wins, the first of equals.
LARGE_SHARE, GROUPS = 8, (12, 48, 96)
#: Rows of one (length, bucket) at most, about; and the fewest buckets.
BUCKET_ROWS, LEAST_BUCKETS = 1_000_000, 64


@dataclass
class Run:
    """`n` sequences numbered from `first` that are filled alike."""

    first: int
    n: int
    used: int


@dataclass(frozen=True)
class Slots:
    """Pieces of `length` with ranks rank..rank+n-1 go to sequences first..first+n-1 at `offset`."""

    length: int
    rank: int
    n: int
    first: int
    offset: int


def configurations(sizes: list[int], demand: list[int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Whole multiplicities (rounded down) of an optimal fractional solution of the configuration program."""
    k = len(sizes)
    basis = np.diag([float(capacity // s) for s in sizes])
    need = np.array(demand, float)
    most = capacity // min(sizes)
    for _ in range(60 * k):
        price = np.linalg.solve(basis.T, np.ones(k))
        best, back = np.zeros(capacity + 1), []
        for _ in range(most):  # best value with one more item
            options = np.full((k + 1, capacity + 1), -1.0)
            options[k] = best
            for g, s in enumerate(sizes):
                if price[g] > 0:
                    options[g, s:] = best[: capacity + 1 - s] + price[g]
            pick = options.argmax(axis=0)
            back.append(pick)
            best = options[pick, np.arange(capacity + 1)]
        if best[capacity] <= 1 + 1e-9:
            break
        column, at = np.zeros(k), capacity
        for pick in reversed(back):
            g = int(pick[at])
            if g < k:
                column[g] += 1
                at -= sizes[g]
        level, step = np.linalg.solve(basis, need), np.linalg.solve(basis, column)
        ratio = np.where(step > 1e-12, level / np.where(step > 1e-12, step, 1), np.inf)
        basis[:, int(ratio.argmin())] = column
    level = np.linalg.solve(basis, need)
    found = [(tuple(int(round(x)) for x in basis[:, j]), int(np.floor(level[j] + 1e-9))) for j in range(k)]
    return [(c, n) for c, n in found if n > 0]


class Plan:
    """Places for a histogram {length: count}; lengths lie between 1 and capacity."""

    def __init__(self, counts: dict[int, int], capacity: int, groups: int):
        self.capacity, self.slots, self.sequences = capacity, [], 0
        self.left = {n: c for n, c in counts.items() if c > 0}
        self.rank: dict[int, int] = defaultdict(int)
        self.open: dict[int, list[Run]] = defaultdict(list)
        self.free: list[int] = []
        self._grouped(groups)
        for length in sorted(self.left, reverse=True):
            self._best_fit(length, self.left[length])

    def _put(self, length: int, run: Run, n: int) -> Run:
        """The first n sequences of the run take one piece each; returns them."""
        self.slots.append(Slots(length, self.rank[length], n, run.first, run.used))
        self.rank[length] += n
        self.left[length] -= n
        return Run(run.first, n, run.used + length)

    def _keep(self, run: Run) -> None:
        free = self.capacity - run.used
        if run.n and free >= 0:
            if not self.open[free]:
                insort(self.free, free)
            self.open[free].append(run)

    def _grouped(self, groups: int) -> None:
        large = sorted((n for n in self.left if self.capacity // LARGE_SHARE < n < self.capacity), reverse=True)
        total = sum(self.left[n] for n in large)
        if not total:
            return
        groups = min(groups, total)
        sizes: list[int] = []
        members: list[list[list[int]]] = []  # of each group: [length, count], longest first
        seen = 0
        for n in large:
            c = self.left[n]
            while c:
                g = min(groups - 1, seen * groups // total)
                room = c if g == groups - 1 else min(c, -(-(g + 1) * total // groups) - seen)
                if not members or g != self._group:
                    self._group = g
                    if not sizes or sizes[-1] != n:
                        sizes.append(n)
                        members.append([])
                members[-1].append([n, room])
                seen, c = seen + room, c - room
        demand = [sum(c for _, c in m) for m in members]
        for pattern, n in configurations(sizes, demand, self.capacity):
            runs = [Run(self.sequences, n, 0)]
            self.sequences += n
            for g, times in enumerate(pattern):
                for _ in range(times):
                    runs = self._substitute(runs, members[g])
            for run in runs:
                self._keep(run)

    def _substitute(self, runs: list[Run], group: list[list[int]]) -> list[Run]:
        """Real pieces of the group, longest first, take one rounded place in each sequence."""
        done = []
        for run in runs:
            first, n = run.first, run.n
            while n and group:
                length, there = group[0]
                k = min(n, there)
                done.append(self._put(length, Run(first, k, run.used), k))
                first, n = first + k, n - k
                group[0][1] -= k
                if not group[0][1]:
                    group.pop(0)
            if n:
                done.append(Run(first, n, run.used))
        return done

    def _best_fit(self, length: int, n: int) -> None:
        while n:
            at = bisect_left(self.free, length)
            if at < len(self.free):
                free = self.free[at]
                run = self.open[free].pop()
                if not self.open[free]:
                    self.free.pop(at)
                each = free // length
                k = min(run.n, n // each) if each > 1 else 0
                if k:  # k sequences are filled up with `each` pieces
                    part = Run(run.first, k, run.used)
                    for _ in range(each):
                        part = self._put(length, part, k)
                    self._keep(part)
                    self._keep(Run(run.first + k, run.n - k, run.used))
                    n -= k * each
                elif each > 1:
                    part, m = Run(run.first, 1, run.used), min(each, n)
                    for _ in range(m):
                        part = self._put(length, part, 1)
                    self._keep(part)
                    self._keep(Run(run.first + 1, run.n - 1, run.used))
                    n -= m
                else:
                    k = min(run.n, n)
                    self._keep(self._put(length, run, k))
                    self._keep(Run(run.first + k, run.n - k, run.used))
                    n -= k
            else:
                new = max(1, n // (self.capacity // length))
                self._keep(Run(self.sequences, new, 0))
                self.sequences += new


def plan(counts: dict[int, int], capacity: int) -> Plan:
    """The best of a few groupings, the first of equals; the result depends on the histogram alone. No packing has fewer
    sequences than the volume fills, so a grouping that gets there ends the search."""
    volume = -(-sum(n * c for n, c in counts.items()) // capacity)
    best = None
    for g in GROUPS:
        p = Plan(dict(counts), capacity, g)
        if best is None or p.sequences < best.sequences:
            best = p
        if best.sequences <= volume:
            break
    return best



def token_pieces(docs: DataFrame, capacity: int, tokenizer: str = DEFAULT_TOKENIZER, end_id: int = 1) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): each document's ids and the end id, cut only where they exceed capacity.
    Null and empty texts are the end id alone; a text of any length is encoded whole. Repeated rows are packed as often as
    they occur; rows with a null doc_id are packed like any other."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, end = text_encoder(tokenizer), np.array([end_id], "<u4").tobytes()
        for b in batches:
            rows, piece, start, length, crc = [], [], [], [], []
            for i, ids in enumerate(encode.each(b.column(1))):
                ids += end
                for p, at in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[at : at + 4 * capacity]
                    rows.append(i)
                    piece.append(p)
                    start.append(at // 4)
                    length.append(len(part) // 4)
                    crc.append(zlib.crc32(part))
            out = [b.column(0).take(pa.array(rows, pa.int64())), pa.array(piece, pa.int32()), *(pa.array(x, pa.int64()) for x in (start, length, crc))]
            yield pa.RecordBatch.from_arrays(out, ["doc_id", "piece", "start", "length", "ids_crc32"])

    rows = docs.select(F.col("doc_id").cast("long"), text_of().alias("text"))
    return map_bounded(rows, run, "doc_id long, piece int, start long, length long, ids_crc32 long", memos=True)


def ranked_by_length(pieces: DataFrame, n: int) -> DataFrame:
    """Adds `rank`, from 0 and without gaps among pieces of one length. A length that very many pieces share is dealt out
    over buckets; the buckets' counts give each its first rank."""
    buckets = max(LEAST_BUCKETS, -(-n // BUCKET_ROWS))
    dealt = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)))
    counts = dealt.groupBy("length", "bucket").agg(F.count("*").alias("n"))
    up = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    first = counts.select("length", "bucket", F.coalesce(F.sum("n").over(up), F.lit(0)).alias("first_rank"))
    inside = Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "ids_crc32")
    return dealt.withColumn("row", F.row_number().over(inside) - 1).join(first, ["length", "bucket"]).withColumn("rank", F.col("first_rank") + F.col("row")).drop("bucket", "row", "first_rank")


def place(ranked: DataFrame, slots: list[Slots]) -> DataFrame:
    """Adds sequence_id and offset from the plan, whose size is bounded by the number of lengths."""
    slots = sorted(slots, key=lambda s: (s.length, s.rank))
    width = 44
    keys = np.array([(s.length << width) + s.rank for s in slots], np.int64)
    ranks, first, offset = (np.array([getattr(s, f) for s in slots], np.int64) for f in ("rank", "first", "offset"))
    names = ["doc_id", "piece", "start", "length", "ids_crc32"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            length, rank = (b.column(i).to_numpy(zero_copy_only=False) for i in (3, 5))
            at = np.searchsorted(keys, (length << width) + rank, side="right") - 1
            seq = first[at] + rank - ranks[at]
            yield pa.RecordBatch.from_arrays([*(b.column(i) for i in range(5)), pa.array(seq), pa.array(offset[at])], [*names, "sequence_id", "offset"])

    return ranked.select(*names, "rank").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def pack_documents(docs: DataFrame, capacity: int = 4096, tokenizer: str = DEFAULT_TOKENIZER, end_id: int = 1) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset): every piece's place; offsets in a sequence leave no
    gap. An empty table gives no rows."""
    pieces = cut(token_pieces(docs, capacity, tokenizer, end_id), "pieces")
    counts = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `capacity` rows
    return place(ranked_by_length(pieces, sum(counts.values())), plan(counts, capacity).slots)
