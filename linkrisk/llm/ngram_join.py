"""Jaccard join of documents on sets of word n-grams, up to connected components.

1. Every document's set becomes sorted 64-bit hashes; equal sets (128-bit digests) are one from here on.
2. Two sets that link differ in few elements, so where the hashes are dealt over many parts they agree in some parts wholly: a
   part's digest is a signature. A set that shares no signature with another has no link, with odds below 1e-9 for a pair
   at the threshold; all later steps are exact. Most sets end here.
3. Each set is held against the one set that it shares most signatures with, in tiles of a leader and some followers. Links
   found make the first components; nothing is concluded from a shared signature alone.
4. Elements are ordered by how many sets have them, rarest first. Sets that link share one of their first elements (so many
   that the rest is too small for the overlap), so templates, which are common by nature, bring nobody together. Sets that share
   such an element and are not connected yet form places.
5. A place is cut into blocks by bands of set size, and blocks of its lesser components meet all blocks of the same and the
   next bands in tiles. In a tile hashed bitmap signatures bound each overlap from above by bit counts, and what
   passes is decided by intersecting the sorted arrays. Pairs that are connected already are skipped.

No pair list is ever made, and no step depends on how often a set, signature or element occurs. Sets are always joined by a
shuffle, so that a plan that works on a little data is the plan for much.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from linkrisk.llm.common import cut, free_name, map_bounded, text_of
from linkrisk.llm.components import connected_components
from linkrisk.llm.tokenizer import texts

#: Sets of a block in a tile; followers that meet their leader in one tile.
TILE, FOLLOWERS = 128, 64
#: An element in more than this share of all (element, set) rows is joined by broadcast; there are no more than its inverse.
HOT_SHARE = 1 / 65536
#: Texts whose entries are held at once.
BATCH = 2500
#: Parts, over all rounds, in which a set is dealt at least.
ROUND_PARTS = 112
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_U = np.uint64


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> _U(27))) * _U(0x94D049BB133111EB)
    return h ^ (h >> _U(31))


class Shingler:
    """Sets of word n-grams as sorted arrays of 64-bit hashes. Words are runs of anything but ASCII white space, A-Z in lower
    case; a text with fewer than n words has its whole sequence as one element, a text without words none."""

    def __init__(self, n: int):
        self.n = n
        self._grow(1 << 14)

    def _grow(self, size: int) -> None:
        self._up, self._down = (np.full(size, b, np.uint64) for b in (_BASE, _INVERSE))
        self._up[0] = self._down[0] = 1
        np.multiply.accumulate(self._up, out=self._up)
        np.multiply.accumulate(self._down, out=self._down)

    def words(self, text: str) -> np.ndarray:
        """A hash of each word."""
        data = np.frombuffer(text.encode().translate(_LOWER), np.uint8)
        if not len(data):
            return np.zeros(0, np.uint64)
        edge = np.flatnonzero(np.diff(_SPACE[data], prepend=True, append=True))
        start, end = edge[::2], edge[1::2]
        if len(data) >= len(self._up):
            self._grow(1 << len(data).bit_length())
        sums = np.zeros(len(data) + 1, np.uint64)
        np.cumsum((data.astype(np.uint64) + _U(1)) * self._up[: len(data)], out=sums[1:])
        return _mix((sums[end] - sums[start]) * self._down[start] + (end - start).astype(np.uint64))

    def __call__(self, text: str) -> np.ndarray:
        w = self.words(text)
        if not len(w):
            return w
        k = min(self.n, len(w))
        h = np.zeros(len(w) - k + 1, np.uint64)
        for i in range(k):
            h = (h + w[i : len(w) - k + 1 + i]) * _U(_BASE)
            h ^= h >> _U(29)
        return np.unique(_mix(h))


@dataclass(frozen=True)
class Threshold:
    """Jaccard similarity of at least num / den, decided in whole numbers."""

    num: int
    den: int

    def classes(self, size: int) -> list[int]:
        """Size classes k, with 2^k parts a round, in which a set of this size is dealt: its own, and the next one if a larger
        partner may have that. A part then holds about 0.75 / (1 - t) to 1.5 / (1 - t) elements."""
        mean = 0.75 * self.den / (self.den - self.num)

        def own(n: float) -> int:
            return max(1, int(np.floor(np.log2(max(n / mean, 1)))))

        return sorted({own(size), own(size * self.den // self.num)})

    def band(self, n: Column) -> Column:
        """Number of the band of a set's size: of two sets that link, the bands are the same or next to each other."""
        return F.floor(F.ln(n) / (1.000001 * float(np.log(self.den / self.num)))).cast("int")

    def first(self, n: Column) -> Column:
        """How many of a set's elements, in any common order, must hold one of another set that it links with."""
        return n - F.floor((n * self.num + (self.den - 1)) / self.den) + 1

    def overlap(self, a: np.ndarray | int, b: np.ndarray | int) -> np.ndarray | int:
        """The least intersection with which sets of these sizes link."""
        return -(-self.num * (a + b) // (self.num + self.den))


def set_id(hashes: np.ndarray) -> bytes:
    return xxhash.xxh3_128_digest(hashes.tobytes())


def short_key(own: bytes) -> int:
    """The first half of a set's id, for the steps that only look for candidates."""
    return int.from_bytes(own[:8], "big", signed=True)


def signatures(hashes: np.ndarray, t: Threshold) -> np.ndarray:
    """Digests of the parts of a set over enough rounds of dealing. Parts of very few elements say too little and are left
    out; of a pair at the threshold more than twenty parts are expected to agree, so none does with odds below 1e-9."""
    n = len(hashes)
    least = min(4, -(-n // 3))
    out = []
    for k in t.classes(n):
        for r in range(-(-ROUND_PARTS // (1 << k))):
            h = _mix(hashes + _U((k * 64 + r + 1) * 0x632BE59BD9B4E019 & 0xFFFFFFFFFFFFFFFF))
            part = (h >> _U(64 - k)).astype(np.int64)
            order = np.argsort(part, kind="stable")
            part, first = part[order], np.flatnonzero(np.diff(part[order], prepend=-1))
            full = np.diff(first, append=n) >= least
            sums = np.add.reduceat(_mix(h)[order], first)
            out.append(_mix(sums[full] + part[first[full]].astype(np.uint64) * _U(_BASE) + _U(k * 64 + r)))
    return np.concatenate(out)


def document_sets(docs: DataFrame, n: int) -> DataFrame:
    """(doc_id, n_shingles, set_id, key)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles = Shingler(n)
        for b in batches:
            size, ids = [], []
            for t in texts(b.column(1)):
                h = shingles(t or "")
                size.append(len(h))
                ids.append(set_id(h))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(size, pa.int64()), pa.array(ids, pa.binary()), pa.array(map(short_key, ids), pa.int64())], ["doc_id", "n_shingles", "set_id", "key"])

    return map_bounded(docs.select(F.col("doc_id").cast("long"), text_of().alias("text")), run, "doc_id long, n_shingles long, set_id binary, key long")


def _stars(keys: np.ndarray, sets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of entries (key, set): for each key the least set, and the other sets tied to it as rows (least, other)."""
    order = np.lexsort((sets, keys))
    keys, sets = keys[order], sets[order]
    first = np.diff(keys, prepend=~keys[:1]) != 0
    least = sets[np.flatnonzero(first)][np.cumsum(first) - 1]
    ties = np.stack([least, sets], axis=1)[least != sets]
    return keys[first], sets[first], np.unique(ties, axis=0) if len(ties) else ties


def ties(docs: DataFrame, n: int, t: Threshold, buckets: int) -> DataFrame:
    """(a, b, n): keys of sets that share a signature, tied to the least one, and by how many signatures. Keys are 64 bits: two
    sets with one key are taken for one here, and told apart by what follows."""

    def tie_batch(out: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(out), -1, np.int32)), pa.array(out[:, 0]), pa.array(out[:, 1]), pa.nulls(len(out), pa.binary())], ["bucket", "a", "b", "entries"])

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles = Shingler(n)
        for b in (part for whole in batches for part in _parts(whole)):
            keys, sets, seen = [], [], set()
            for text in texts(b.column(0)):
                h = shingles(text)
                if not len(h) or (own := set_id(h)) in seen:
                    continue
                seen.add(own)
                keys.append(signatures(h, t))
                sets.append(np.full(len(keys[-1]), short_key(own), np.int64))
            if not keys:
                continue
            key, least, tied = _stars(np.concatenate(keys), np.concatenate(sets))
            if len(tied):
                yield tie_batch(tied)
            home = (key % _U(buckets)).astype(np.int32)
            key = key >> _U(24)  # 40 bits inside a bucket; a false tie only makes a cluster larger
            order = np.argsort(home, kind="stable")
            cuts = np.searchsorted(home[order], np.arange(buckets + 1))
            numbers, packed = [], []
            for i in range(buckets):
                if cuts[i] < cuts[i + 1]:
                    rows = order[cuts[i] : cuts[i + 1]]
                    numbers.append(i)
                    packed.append(key[rows].astype("<u8").view(np.uint8).reshape(-1, 8)[:, :5].tobytes() + least[rows].tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(numbers, pa.int32()), pa.nulls(len(numbers), pa.int64()), pa.nulls(len(numbers), pa.int64()), pa.array(packed, pa.binary())], ["bucket", "a", "b", "entries"])

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[bytes] = []
        now = None

        def out() -> Iterator[pa.RecordBatch]:
            keys, sets = [], []
            for data in held:
                k = len(data) // 13
                wide = np.zeros((k, 8), np.uint8)
                wide[:, :5] = np.frombuffer(data, np.uint8, 5 * k).reshape(-1, 5)
                keys.append(wide.view("<u8").ravel())
                sets.append(np.frombuffer(data, np.int64, k, 5 * k))
            if keys:
                tied = _stars(np.concatenate(keys), np.concatenate(sets))[2]
                yield pa.RecordBatch.from_arrays([pa.array(tied[:, 0]), pa.array(tied[:, 1])], ["a", "b"])
            held.clear()

        for b in batches:
            for bucket, a, z, entries in zip(*(b.column(i).to_pylist() for i in range(4)), strict=True):
                if bucket != now:
                    yield from out()
                    now = bucket
                if entries is None:
                    yield pa.RecordBatch.from_arrays([pa.array([a]), pa.array([z])], ["a", "b"])
                else:
                    held.append(entries)
        yield from out()

    dealt = map_bounded(docs.select(text_of().alias("text")), deal, "bucket int, a long, b long, entries binary")
    spread = F.when(F.col("bucket") < 0, F.pmod(F.xxhash64("a", "b"), F.lit(buckets))).otherwise(0)
    return map_bounded(dealt.repartition("bucket", spread).sortWithinPartitions("bucket"), meet, "a long, b long").groupBy("a", "b").agg(F.count("*").alias("n"))


def _parts(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    for at in range(0, len(batch), BATCH):
        yield batch.slice(at, BATCH)


class Tile:
    """Sets that are held against each other; union-find over their places."""

    def __init__(self, sets: list[np.ndarray], t: Threshold):
        self.sets, self.t = sets, t
        self.size = np.array([len(s) for s in sets], np.int64)
        self.root = np.arange(len(sets))
        bits = 64
        while bits < 2 * int(np.median(self.size)) and bits < 1 << 15:
            bits *= 2
        self.maps = np.zeros((len(sets), bits // 64), np.uint64)
        for i, s in enumerate(sets):
            spot = (s % _U(bits)).astype(np.int64)
            np.bitwise_or.at(self.maps[i], spot >> 6, _U(1) << (spot & 63).astype(np.uint64))

    def find(self, i: int) -> int:
        root = self.root
        while root[i] != i:
            root[i] = root[root[i]]
            i = int(root[i])
        return i

    def join(self, i: int, j: int) -> None:
        a, b = self.find(i), self.find(j)
        self.root[max(a, b)] = min(a, b)

    def compare(self, i: int, others: np.ndarray) -> None:
        """Links set i with those of the others that it is near enough to, unless they are connected already."""
        if not len(others):
            return
        t, n, m = self.t, self.size[i], self.size[others]
        need = t.overlap(n, m)
        apart = np.bitwise_count(self.maps[others] ^ self.maps[i]).sum(axis=1, dtype=np.int64)
        near = (need <= np.minimum(n, m)) & ((n + m - apart) // 2 >= need)
        for j, least in zip(others[near].tolist(), need[near].tolist(), strict=True):
            if self.find(i) != self.find(j):
                a, b = (self.sets[i], self.sets[j]) if n <= self.size[j] else (self.sets[j], self.sets[i])
                at = np.searchsorted(b, a)
                at[at == len(b)] = 0
                if int((b[at] == a).sum()) >= least:
                    self.join(i, j)


def _decide(rows: DataFrame, t: Threshold) -> DataFrame:
    """(a, b): labels that links connect, from tiles of (place, tile, set_id, label, fixed, hashes). Sets of one label are
    connected beforehand; fixed sets are held against all others of their tile."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []

        def out() -> pa.RecordBatch:
            labels, fixed, sets = zip(*held, strict=True)
            held.clear()
            tile = Tile(list(sets), t)
            first: dict[bytes, int] = {}
            for i, x in enumerate(labels):
                tile.join(first.setdefault(x, i), i)
            for i in np.flatnonzero(fixed).tolist():
                mine = tile.find(i)
                tile.compare(i, np.array([j for j in range(len(sets)) if tile.find(j) != mine], np.int64))
            ties = {(labels[tile.find(i)], x) for i, x in enumerate(labels)}
            a, b = zip(*sorted(p for p in ties if p[0] != p[1])) if any(p[0] != p[1] for p in ties) else ((), ())
            return pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], ["a", "b"])

        for batch in batches:
            cols = [batch.column(i).to_pylist() for i in range(4)]
            for place, no, label, fixed, hashes in zip(*cols, batch.column(4), strict=True):
                if (place, no) != now:
                    if held:
                        yield out()
                    now = (place, no)
                held.append((label, fixed, np.asarray(hashes.values.to_numpy()).view(np.uint64)))
        if held:
            yield out()

    rows = rows.select("place", "tile", "label", "fixed", "hashes")
    return map_bounded(rows.repartition("place", "tile").sortWithinPartitions("place", "tile"), run, "a binary, b binary").distinct()


def _joined(labels: DataFrame, links: DataFrame) -> DataFrame:
    """(set_id, label) after links (a, b) between labels."""
    over = cut(connected_components(links), "label-components").select(F.col("node").alias("label"), F.col("component").alias("over"))
    return cut(labels.join(over, "label", "left").select("set_id", F.coalesce("over", "label").alias("label")), "set-labels")


def candidate_sets(docs: DataFrame, sets: DataFrame, tied: DataFrame, n: int) -> DataFrame:
    """(set_id, key, n, hashes) of the sets that share a signature, or their key, with another."""
    ends = tied.select(F.col("a").alias("key")).union(tied.select(F.col("b").alias("key"))).union(sets.groupBy("key").agg(F.count("*").alias("c")).where("c > 1").select("key")).distinct()
    picked = cut(sets.join(ends, "key", "left_semi").select("rep", "set_id", "key"), "picked-sets")
    some = docs.select(F.col("doc_id").cast("long").alias("rep"), text_of().alias("text")).join(picked.hint("merge"), "rep").select("set_id", "key", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles = Shingler(n)
        for b in batches:
            keep, sizes, hashes = [], [], []
            for i, (own, text) in enumerate(zip(b.column(0).to_pylist(), texts(b.column(2)), strict=True)):
                h = shingles(text)
                if set_id(h) == own:  # another text under the same doc_id is not this set
                    keep.append(i)
                    sizes.append(len(h))
                    hashes.append(h.view(np.int64))
            ends = np.cumsum([0, *sizes])
            lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(hashes) if hashes else np.zeros(0, np.int64)))
            at = pa.array(keep, pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at), pa.array(sizes, pa.int64()), lists], ["set_id", "key", "n", "hashes"])

    found = cut(map_bounded(some, run, "set_id binary, key long, n long, hashes array<long>"), "candidate-sets")
    if found.count() > picked.count():  # rows that repeat a doc_id and its text
        found = cut(found.dropDuplicates(["set_id"]), "candidate-sets")
    return found


def leader_links(sets: DataFrame, tied: DataFrame, t: Threshold) -> DataFrame:
    """(a, b): links of sets with the one that they share most signatures with."""
    best = tied.groupBy("b").agg(F.max_by("a", F.struct("n", -F.col("a"))).alias("a"))
    named = best.join(sets.select("set_id", F.col("key").alias("b")), "b").join(sets.select(F.col("set_id").alias("place"), F.col("key").alias("a")), "a")
    pairs = cut(named.where("place <> set_id").select("place", "set_id"), "followers")
    tiles = cut(pairs.groupBy("place").agg(F.ceil(F.count("*") / FOLLOWERS).alias("tiles")), "leaders")
    own = pairs.join(tiles, "place").select("place", F.pmod(F.xxhash64("set_id"), F.col("tiles")).cast("string").alias("tile"), "set_id", F.lit(False).alias("fixed"))
    lead = tiles.select("place", F.explode(F.sequence(F.lit(0).cast("long"), F.col("tiles") - 1).cast("array<string>")).alias("tile"), F.col("place").alias("set_id"), F.lit(True).alias("fixed"))
    rows = sets.select("set_id", "hashes").join(own.unionByName(lead).hint("merge"), "set_id")
    return _decide(rows.withColumn("label", F.col("set_id")), t)


def first_elements(sets: DataFrame, t: Threshold) -> DataFrame:
    """(h, set_id, n): the elements, rarest first, of which sets that link share one; those that only one set has are counted
    but not listed."""
    each = sets.select("set_id", "n", F.explode("hashes").alias("h"))
    shared = cut(each.groupBy("h").agg(F.count("*").alias("df")).where("df > 1"), "shared-elements")
    limit = max(1.0, (sets.agg(F.sum("n")).first()[0] or 0) * HOT_SHARE)
    usual = each.join(shared.where(F.col("df") <= limit).hint("merge"), "h")
    common = each.join(F.broadcast(shared.where(F.col("df") > limit)), "h")
    rows = usual.unionByName(common)
    whole, order = Window.partitionBy("set_id"), Window.partitionBy("set_id").orderBy("df", "h")
    ranked = rows.withColumn("alone", F.col("n") - F.count("*").over(whole)).withColumn("r", F.row_number().over(order))
    return ranked.where(F.col("alone") + F.col("r") <= t.first(F.col("n"))).select("h", "set_id", "n")


def open_places(sets: DataFrame, labels: DataFrame, t: Threshold) -> DataFrame:
    """(place, set_id, n, label): sets of different labels that first elements bring together."""
    first = cut(first_elements(sets, t).join(labels, "set_id"), "first-elements")
    several = first.groupBy("h").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.min("set_id").alias("least")).where("lo <> hi").select("h", "least")
    met = cut(first.join(several, "h").select("least", "set_id", "n", "label").distinct(), "open-elements")
    places = connected_components(met.select(F.col("least").alias("a"), F.col("set_id").alias("b")))
    return met.select("set_id", "n", "label").distinct().join(places.select(F.col("node").alias("set_id"), F.col("component").alias("place")), "set_id")


def block_links(sets: DataFrame, places: DataFrame, t: Threshold) -> DataFrame:
    """(a, b): links between sets of different labels in a place. All but the place's largest label are held against all."""
    by_label = places.groupBy("place", "label").agg(F.count("*").alias("c"))
    main = by_label.groupBy("place").agg(F.max_by("label", F.struct("c", "label")).alias("main"))
    members = cut(places.join(main, "place").select("place", "set_id", "label", t.band(F.col("n")).alias("band"), (F.col("label") != F.col("main")).alias("lesser")), "place-members")
    blocks = members.groupBy("place", "band").agg(F.ceil(F.count("*") / TILE).alias("all"), F.ceil(F.count_if("lesser") / TILE).alias("some"))
    blocks = cut(blocks.withColumnRenamed("band", "other"), "place-blocks")
    near = members.withColumn("other", F.explode(F.sequence(F.col("band") - 1, F.col("band") + 1))).join(blocks, ["place", "other"])
    zero = F.lit(0).cast("long")

    def upto(n: str) -> Column:
        return F.when(F.col(n) > 0, F.sequence(zero, F.col(n) - 1))  # null: no rows

    lesser = near.where("lesser").select("place", "set_id", "label", "band", "other", F.explode(upto("all")).alias("their"))
    lesser = lesser.join(blocks.select("place", F.col("other").alias("band"), "some"), ["place", "band"]).withColumn("own", F.pmod(F.xxhash64("set_id", F.lit(7)), F.col("some")))
    fixed = lesser.select("place", "set_id", "label", F.concat_ws(":", "band", "own", "other", "their").alias("tile"), F.lit(True).alias("fixed"))
    rest = near.select("place", "set_id", "label", "band", "other", F.explode(upto("some")).alias("their"))
    rest = rest.join(blocks.select("place", F.col("other").alias("band"), "all"), ["place", "band"]).withColumn("own", F.pmod(F.xxhash64("set_id"), F.col("all")))
    rest = rest.select("place", "set_id", "label", F.concat_ws(":", "other", "their", "band", "own").alias("tile"), F.lit(False).alias("fixed"))
    both = fixed.unionByName(rest).groupBy("place", "tile", "set_id", "label").agg(F.max("fixed").alias("fixed"))
    return _decide(sets.select("set_id", "hashes").join(both.hint("merge"), "set_id"), t)


def set_roots(docs: DataFrame, sets: DataFrame, n: int, t: Threshold) -> DataFrame:
    """(set_id, root) of the sets that may link with another; sets with one root are connected."""
    spark = docs.sparkSession
    total = sets.agg(F.sum("n_shingles")).first()[0] or 0
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-total // 4_000_000))
    tied = cut(ties(docs, n, t, buckets), "ties")
    some = candidate_sets(docs, sets, tied, n)
    labels = _joined(some.select("set_id", F.col("set_id").alias("label")), cut(leader_links(some, tied, t), "leader-links"))
    places = cut(open_places(some, labels, t), "places")
    if places.limit(1).count():
        labels = _joined(labels, cut(block_links(some, places, t), "block-links"))
    return labels.withColumnRenamed("label", "root")


def jaccard_components(docs: DataFrame, n: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """(doc_id, n_shingles, component_id): documents with Jaccard >= num/den on sets of n-word shingles are linked, and
    component_id is the least doc_id that links reach.

    Null and empty texts, and texts without words, have no shingles and no links. Equal texts are linked. A row without
    doc_id has a null component. Repeated rows come back as often as they occur. A text of any length is one set of all its
    shingles. A link found is a link; one at the threshold is missed with odds below 1e-9, one above it with lower ones."""
    t = Threshold(num, den)
    each = cut(document_sets(docs, n), "document-sets")
    sets = cut(each.where("n_shingles > 0 and doc_id is not null").groupBy("set_id").agg(F.min("doc_id").alias("rep"), F.first("n_shingles").alias("n_shingles"), F.first("key").alias("key")), "sets")
    roots = cut(set_roots(docs, sets, n, t), "roots")
    owned = cut(sets.join(roots, "set_id", "left").select("set_id", "rep", F.coalesce("root", "set_id").alias("root")), "owned")
    least = cut(owned.groupBy("root").agg(F.min("rep").alias("component_id")), "components")
    by_set = cut(owned.join(least, "root").select("set_id", "component_id"), "set-components")
    linked = each.join(by_set, "set_id", "left")
    return linked.select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def one_of_each(docs: DataFrame, n: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """The documents, all columns, without those that links connect to a document of a smaller doc_id. Of rows that repeat a
    doc_id one stays; rows without doc_id all stay."""
    groups = cut(jaccard_components(docs, n, num, den), "groups")
    key = free_name(docs, "kept_id")
    kept = groups.where("doc_id = component_id").select(F.col("doc_id").alias(key)).distinct()
    known = docs.where(F.col("doc_id").isNotNull()).join(kept.hint("merge"), F.col("doc_id") == F.col(key), "left_semi").dropDuplicates(["doc_id"])
    return known.unionByName(docs.where(F.col("doc_id").isNull()))
