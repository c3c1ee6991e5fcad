"""Exact near-duplicate vectors by dual traversal of cover trees.

Unit vectors are compared by Euclidean distance, of which the cosine threshold is a fixed value. The top of the tree is built
from a sample of vectors, which grows with a power of their number: every vector goes to its nearest top node, whose covering radius is then measured over all
its vectors. Pairs of top nodes that lie further apart than both radii and the threshold hold no link. The rest are tiles;
in a tile each side gets a tree of its own, nested levels whose radii halve, and pairs of nodes are pruned (or counted
as a whole, where all their vectors must link) by the same bounds before single vectors are compared in double precision.

In data without structure no bound prunes and the traversal ends in comparing all pairs; links are counted, never listed.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkrisk.llm.common import cut
from linkrisk.llm.components import connected_components

#: Top nodes: this many, or a power of the number of vectors where that is more; vectors sampled for each of them.
TOP, TOP_POWER, SAMPLE = 1024, 0.4, 4
#: Vectors in a block (least, most; what one task holds of a side) and in a leaf; vectors to a child, at least, on average.
BLOCK_RANGE, LEAF, SHARE = (512, 8192), 64, 16
#: Pairs of nodes looked at together.
FRONT = 1 << 15
#: Slack of the bounds against rounding; pairs within it are always compared. A distance is the root of a difference that is
#: right to some 1e-16, so near 0 it is right to some 1e-8.
SLACK = 1e-7


def unit(vectors: np.ndarray) -> np.ndarray:
    return vectors / np.sqrt((vectors * vectors).sum(axis=1))[:, None]


def spread_out(x: np.ndarray, most: int, radius: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Centres chosen furthest first until all vectors lie within the radius, or there are enough: (places of the centres,
    nearest centre of each vector, distance to it)."""
    centres, near = [0], np.zeros(len(x), np.int64)
    gap = np.sqrt(np.maximum(0, 2 - 2 * (x @ x[0])))
    while len(centres) < most:
        far = int(gap.argmax())
        if gap[far] <= radius:
            break
        d = np.sqrt(np.maximum(0, 2 - 2 * (x @ x[far])))
        closer = d < gap
        near[closer], gap = len(centres), np.minimum(gap, d)
        centres.append(far)
    return np.array(centres), near, gap


class CoverTree:
    """Nodes in one array each: centre, covering radius, children (a range of nodes) and vectors (a range of `order`).

    Levels halve: the children of a node of scale s lie further than s/2 apart and cover all its vectors within s/2. Where that
    takes more than one child for SHARE vectors the node is a leaf, whose vectors are compared directly."""

    def __init__(self, x: np.ndarray):
        self.x, self.order = x, np.arange(len(x))
        centre, radius, child, span = [0], [float(np.sqrt(np.maximum(0, 2 - 2 * (x @ x[0])).max()))], [(0, 0)], [(0, len(x))]
        queue = [(0, 2.0)]
        while queue:
            node, scale = queue.pop()
            lo, hi = span[node]
            if hi - lo <= LEAF or radius[node] == 0:
                continue
            while scale / 2 >= radius[node] and scale > 1e-6:
                scale /= 2
            rows = self.order[lo:hi].copy()
            centres, near, gap = spread_out(x[rows], max(2, (hi - lo) // SHARE), scale / 2)
            if len(centres) < 2 or gap.max() > scale / 2:
                continue
            by = np.argsort(near, kind="stable")
            self.order[lo:hi] = rows[by]
            ends = np.searchsorted(near[by], np.arange(len(centres) + 1))
            first = len(centre)
            child[node] = (first, first + len(centres))
            for i, c in enumerate(centres):
                centre.append(int(rows[c]))
                radius.append(float(gap[near == i].max()))
                child.append((0, 0))
                span.append((lo + int(ends[i]), lo + int(ends[i + 1])))
                queue.append((first + i, scale / 2))
        self.centre, self.radius = np.array(centre), np.array(radius)
        self.child, self.span = np.array(child), np.array(span)


def _expanded(tree: CoverTree, nodes: np.ndarray, others: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    lo, hi = tree.child[nodes].T
    k = hi - lo
    return np.repeat(lo, k) + np.arange(int(k.sum())) - np.repeat(np.cumsum(k) - k, k), np.repeat(others, k)


class Links:
    """Counts of links and connected labels of two sides (the same one twice for a block with itself)."""

    def __init__(self, a: CoverTree, b: CoverTree, cosine: float):
        self.a, self.b, self.same = a, b, a is b
        self.count = [np.zeros(len(a.x), np.int64), np.zeros(len(b.x), np.int64)]
        self.ties: list[np.ndarray] = []  # rows (place in a, place in b) that connect what links
        self.cosine, self.reach = cosine, float(np.sqrt(2 - 2 * cosine))
        self.traverse()

    def whole(self, p: int, q: int) -> None:
        """All vectors of two nodes link."""
        rows, cols = self.a.order[slice(*self.a.span[p])], self.b.order[slice(*self.b.span[q])]
        self.count[0][rows] += len(cols)
        self.count[1][cols] += len(rows)
        if self.same:
            self.count[0][np.intersect1d(rows, cols)] -= 1
        self.ties += [np.stack([rows, np.full(len(rows), cols[0])], axis=1), np.stack([np.full(len(cols), rows[0]), cols], axis=1)]

    def compare(self, rows: np.ndarray, cols: np.ndarray) -> None:
        near = self.a.x[rows] @ self.b.x[cols].T >= self.cosine
        if self.same:
            near &= rows[:, None] != cols[None, :]
        if near.any():
            self.count[0][rows] += near.sum(axis=1)
            self.count[1][cols] += near.sum(axis=0)
            i, j = np.nonzero(near)
            self.ties.append(np.stack([rows[i], cols[j]], axis=1))
            if sum(map(len, self.ties)) > 2_000_000:
                self.ties = [self.labelled()]

    def traverse(self) -> None:
        a, b = self.a, self.b
        stack = [(np.zeros(1, np.int64), np.zeros(1, np.int64))]
        leaf_pairs = []
        while stack:
            p, q = stack.pop()
            if len(p) > FRONT:
                stack.append((p[FRONT:], q[FRONT:]))
                p, q = p[:FRONT], q[:FRONT]
            gap = np.sqrt(np.maximum(0, 2 - 2 * np.einsum("ij,ij->i", a.x[a.centre[p]], b.x[b.centre[q]])))
            both = a.radius[p] + b.radius[q]
            inside = gap + both <= self.reach - SLACK
            for i in np.flatnonzero(inside):
                self.whole(int(p[i]), int(q[i]))
            open_ = ~inside & (gap <= both + self.reach + SLACK)
            p, q = p[open_], q[open_]
            leaf_p, leaf_q = a.child[p, 1] == 0, b.child[q, 1] == 0
            done = leaf_p & leaf_q
            leaf_pairs.append(np.stack([p[done], q[done]], axis=1))
            down_a = ~done & ~leaf_p & (leaf_q | (a.radius[p] >= b.radius[q]))
            down_b = ~done & ~down_a
            pa_, qa = _expanded(a, p[down_a], q[down_a])
            qb, pb = _expanded(b, q[down_b], p[down_b])
            if len(pa_) + len(pb):
                stack.append((np.concatenate([pa_, pb]), np.concatenate([qa, qb])))
        pairs = np.concatenate(leaf_pairs)
        pairs = pairs[np.argsort(pairs[:, 0], kind="stable")]
        cuts = np.flatnonzero(np.diff(pairs[:, 0], prepend=-1, append=-1))
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            cols = np.concatenate([b.order[slice(*b.span[n])] for n in pairs[lo:hi, 1]])
            rows = a.order[slice(*a.span[pairs[lo, 0]])]
            step = max(1, 4_000_000 // len(cols))
            for i in range(0, len(rows), step):
                self.compare(rows[i : i + step], cols)

    def labelled(self) -> np.ndarray:
        """Ties of the same connections, at most one for each vector: (place in a, place in b)."""
        n = len(self.a.x)
        ties = np.concatenate(self.ties) if self.ties else np.zeros((0, 2), np.int64)
        shift = 0 if self.same else n
        u, v = ties[:, 0], ties[:, 1] + shift
        label = np.arange(n if self.same else n + len(self.b.x))
        while True:
            low = np.minimum(label[u], label[v])
            new = label.copy()
            np.minimum.at(new, u, low)
            np.minimum.at(new, v, low)
            np.minimum.at(new, label[u], low)
            np.minimum.at(new, label[v], low)
            new = new[new]
            if (new == label).all():
                break
            label = new
        self.label = label
        moved = np.flatnonzero(label != np.arange(len(label)))
        if self.same:
            return np.stack([label[moved], moved], axis=1)
        # a label is the least place, so it lies in a whenever its component has vectors of both sides
        kept = [np.stack([label[moved], moved - n], axis=1)[moved >= n]]
        for m in moved[moved < n]:
            hit = np.flatnonzero(label[n:] == label[m])
            kept.append(np.array([[m, hit[0]]]))
        return np.concatenate(kept)


def clean(vectors: DataFrame) -> DataFrame:
    """(vec_id, embedding) of the vectors that can link; repeated vec_ids are one vector, the least of theirs."""
    kind = vectors.schema["embedding"].dataType.simpleString()
    kind = kind if kind == "array<float>" else "array<double>"  # floats travel as floats
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast(kind).alias("embedding")).where("vec_id is not null and embedding is not null")
    finite = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    some = F.exists("embedding", lambda x: x != 0)
    return v.groupBy("vec_id").agg(F.min("embedding").alias("embedding")).where((F.size("embedding") > 0) & finite & some)


def _matrix(column: pa.Array) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    return flat.reshape(len(column), -1)


def _of_dimension(v: DataFrame, n: int, cosine: float) -> DataFrame:
    """(vec_id, n_links, tie): partial counts and ties from each tile, for vectors of one dimension."""
    most = max(TOP, int(n**TOP_POWER))
    sample = [r["embedding"] for r in v.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE * most).select("embedding").collect()]
    block = int(np.clip(-(-n // 16), *BLOCK_RANGE))
    s = unit(np.array(sample, np.float64))
    tops = s[spread_out(s, int(np.clip(n // (2 * block), 1, most)), 0.0)[0]]
    kind = v.schema["embedding"].dataType.simpleString()
    reach = float(np.sqrt(2 - 2 * cosine))

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if len(b):
                near = unit(_matrix(b.column(1))) @ tops.T
                top = near.argmax(axis=1)
                gap = np.sqrt(np.maximum(0, 2 - 2 * near[np.arange(len(top)), top]))
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(top), pa.array(gap)], ["vec_id", "embedding", "top", "gap"])

    placed = cut(v.mapInArrow(assign, f"vec_id long, embedding {kind}, top long, gap double"), "placed-vectors")
    stats = placed.groupBy("top").agg(F.count("*").alias("n"), F.max("gap").alias("radius")).collect()  # one row per top node
    radius, chunks = np.zeros(len(tops)), np.zeros(len(tops), np.int64)
    for r in stats:
        radius[r["top"]], chunks[r["top"]] = r["radius"], -(-r["n"] // block)
    first = np.cumsum(chunks) - chunks
    total = int(chunks.sum())
    gap = np.sqrt(np.maximum(0, 2 - 2 * tops @ tops.T))
    near = gap <= radius[:, None] + radius[None, :] + reach + SLACK
    near &= (chunks > 0)[:, None] & (chunks > 0)[None, :]
    blocks = [np.arange(first[j], first[j] + chunks[j]) for j in range(len(tops))]

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not len(b):
                continue
            top, salt = b.column(2).to_numpy(), b.column(3).to_numpy()
            own = first[top] + salt % chunks[top]
            for at in range(0, len(b), 1000):  # a vector goes where its own distance leaves room for a link
                some = slice(at, at + 1000)
                far = np.sqrt(np.maximum(0, 2 - 2 * (unit(_matrix(b.column(1).slice(at, 1000))) @ tops.T)))
                close = near[top[some]] & (far <= radius + reach + SLACK)
                close[np.arange(len(close)), top[some]] = True
                each = [np.concatenate([blocks[j] for j in np.flatnonzero(row)]) for row in close]
                rows = at + np.repeat(np.arange(len(each)), [len(x) for x in each])
                other, mine = np.concatenate(each), own[rows]
                tile = np.minimum(mine, other) * total + np.maximum(mine, other)
                for lo in range(0, len(rows), 20_000):
                    part = slice(lo, lo + 20_000)
                    take = pa.array(rows[part])
                    yield pa.RecordBatch.from_arrays([pa.array(tile[part]), pa.array(mine[part]), b.column(0).take(take), b.column(1).take(take)], ["tile", "block", "vec_id", "embedding"])

    def decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []

        def out() -> Iterator[pa.RecordBatch]:
            blocks, ids, x = (np.concatenate(c) for c in zip(*held, strict=True))
            held.clear()
            sides = [CoverTree(unit(x[blocks == k])) for k in np.unique(blocks)]
            names = [ids[blocks == k] for k in np.unique(blocks)]
            if len(sides) == 1 and now // total != now % total:
                return  # the partner is empty
            links = Links(sides[0], sides[-1], cosine)
            tie = links.labelled()
            if len(sides) == 1:
                pairs = [(names[0], links.count[0])]
            else:
                pairs = list(zip(names, links.count, strict=True))
            for name, count in pairs:
                hit = count > 0
                yield pa.RecordBatch.from_arrays([pa.array(name[hit]), pa.array(count[hit]), pa.nulls(int(hit.sum()), pa.int64())], ["vec_id", "n_links", "tie"])
            if len(tie):
                yield pa.RecordBatch.from_arrays([pa.array(names[-1][tie[:, 1]]), pa.array(np.zeros(len(tie), np.int64)), pa.array(names[0][tie[:, 0]])], ["vec_id", "n_links", "tie"])

        for b in batches:
            tiles = b.column(0).to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(tiles)) + 1).tolist(), len(tiles)]
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                if lo == hi:
                    continue
                if tiles[lo] != now:
                    if held:
                        yield from out()
                    now = int(tiles[lo])
                part = b.slice(lo, hi - lo)
                held.append((part.column(1).to_numpy(), part.column(2).to_numpy(), _matrix(part.column(3))))
        if held:
            yield from out()

    salted = placed.select("vec_id", "embedding", "top", F.pmod(F.xxhash64("vec_id"), F.lit(1 << 30)).alias("salt"))
    dealt = salted.mapInArrow(deal, f"tile long, block long, vec_id long, embedding {kind}")
    return dealt.repartition("tile").sortWithinPartitions("tile", "block", "vec_id").mapInArrow(decide, "vec_id long, n_links long, tie long")


def near_duplicates(vectors: DataFrame, cosine: float = 0.9) -> DataFrame:
    """(vec_id, n_links, component_id, kept): links are pairs of vectors of one dimension with cosine >= the threshold.

    Null, empty and zero vectors and those with null or non-finite components link with nothing and are kept; rows that
    repeat a vec_id are one vector (the least of theirs); rows without vec_id are left out. No rows give no rows."""
    spark = vectors.sparkSession
    good = cut(clean(vectors), "vectors")
    sizes = {r["d"]: r["n"] for r in good.groupBy(F.size("embedding").alias("d")).agg(F.count("*").alias("n")).collect()}  # one row per dimension
    found = None
    for d, n in sorted(sizes.items()):
        part = _of_dimension(good.where(F.size("embedding") == d), n, cosine)
        found = part if found is None else found.unionByName(part)
    if found is None:
        found = spark.createDataFrame([], "vec_id long, n_links long, tie long")
    found = cut(found, "links")
    counts = found.groupBy("vec_id").agg(F.sum("n_links").alias("n_links"))
    components = connected_components(found.where("tie is not null").select(F.col("vec_id").alias("a"), F.col("tie").alias("b"))).withColumnRenamed("node", "vec_id")
    every = vectors.select(F.col("vec_id").cast("long").alias("vec_id")).where("vec_id is not null").distinct()
    out = every.join(counts, "vec_id", "left").join(components.select("vec_id", "component"), "vec_id", "left")
    component = F.coalesce("component", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"), component.alias("component_id"), (component == F.col("vec_id")).alias("kept"))
