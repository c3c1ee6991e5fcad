"""Snapshot graphs as EDGE(snap, src, dst): builders, the survivors' filter, counts and degrees."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

EDGE = ("snap", "src", "dst")


def clean_edges(edges: DataFrame) -> DataFrame:
    """No self-links, no repeated links, no open ends."""
    return edges.select(*EDGE).where("src is not null and dst is not null and src <> dst").distinct()


def host_of(url: str = "url"):
    return F.lower(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1))


def page_links(pages: DataFrame, *keep: str) -> DataFrame:
    """(page_id, path): the link targets in a page's markup, with other columns to keep."""
    return pages.select("page_id", *keep, F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("path"))


def web_edges(pages: DataFrame, snaps: int = 3) -> DataFrame:
    """Hosts linked by pages. Relative targets belong to the host that first published them (least page_id); an absolute
    target names its host itself. Snapshot t holds the first (t+1)/snaps of all pages, so it only grows."""
    links = page_links(pages.withColumn("host", host_of()).where("host <> ''"), "host")
    target = host_of("path")
    first = links.where(target == "").groupBy("path").agg(F.min_by("host", "page_id").alias("first_host"))
    ends = links.join(first, "path", "left").withColumn("dst", F.when(target != "", target).otherwise(F.col("first_host")))
    n = pages.agg(F.max("page_id").alias("last"))
    born = ends.join(F.broadcast(n)).select(F.floor(F.col("page_id") * snaps / (F.col("last") + 1)).cast("int").alias("born"), F.col("host").alias("src"), "dst")
    first_seen = born.where("src <> dst").groupBy("src", "dst").agg(F.min("born").alias("born"))
    return first_seen.select(F.explode(F.sequence("born", F.lit(snaps - 1))).alias("snap"), "src", "dst")


def trade_edges(orders: DataFrame, lineitem: DataFrame, years: tuple[int, ...] = (1998, 1999, 2000)) -> DataFrame:
    """Customers and suppliers: a delivery links customer to supplier, a returned one supplier to customer."""
    picked = orders.where(F.year("o_orderdate").between(min(years), max(years))).select("o_orderkey", (F.year("o_orderdate") - min(years)).alias("snap"), F.concat(F.lit("C"), F.col("o_custkey").cast("string")).alias("c"))
    lines = lineitem.select("l_orderkey", F.concat(F.lit("S"), F.col("l_suppkey").cast("string")).alias("s"), (F.col("l_returnflag") == "R").alias("back"))
    both = picked.join(lines, F.col("o_orderkey") == F.col("l_orderkey"))
    return clean_edges(both.select(F.col("snap").cast("int").alias("snap"), F.when(F.col("back"), F.col("s")).otherwise(F.col("c")).alias("src"), F.when(F.col("back"), F.col("c")).otherwise(F.col("s")).alias("dst")))


def event_key():
    return F.get_json_object("props", "$.k").cast("long")


def handoff_edges(events: DataFrame, days: int = 10, snaps: int = 3) -> DataFrame:
    """Users: within one key and block of days, each event hands over to the next one by time."""
    e = events.select("event_id", "ts", F.concat(F.lit("U"), F.col("user_id").cast("string")).alias("src"), event_key().alias("k"), F.floor((F.dayofmonth("ts") - 1) / days).cast("int").alias("snap"))
    following = Window.partitionBy("k", "snap").orderBy("ts", "event_id")
    return clean_edges(e.where(F.col("snap") < snaps).withColumn("dst", F.lead("src").over(following)))


#: Vectors of a block at most, two blocks make a tile; small tables are cut into four blocks, of so many vectors at least.
BLOCK, LEAST_BLOCK = 65536, 4096
#: Cosines this close to the k-th best of a matrix product are computed anew, in the order of the components.
SLACK = 1e-12
#: The same for products in single precision, for each component; a vector with more than CROWDED others that close gets
#: double ones.
SHORT_SLACK, CROWDED = 2.0**-22, 64


def nearest_of_tile(ids: np.ndarray, xs: np.ndarray, other_ids: np.ndarray, others: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(src, dst, cosine): the k nearest others of each vector, ties by id; without a cosine (a zero norm) they come last."""
    order = np.argsort(other_ids, kind="stable")
    other_ids, others = other_ids[order], others[order] + 0.0
    _, which = np.unique(others, axis=0, return_inverse=True)
    by = np.argsort(which.ravel(), kind="stable")
    first = np.searchsorted(which.ravel()[by], which.ravel()[by])
    some = np.sort(by[np.arange(len(by)) - first <= k])  # of equal vectors the k + 1 least ids are enough
    other_ids, others = other_ids[some], others[some]

    def squares(x: np.ndarray) -> np.ndarray:
        out = np.zeros(len(x))
        for d in range(x.shape[1]):
            out += x[:, d] * x[:, d]
        return out

    n1, n2 = squares(xs), squares(others)
    unit = [x / np.where(n > 0, np.sqrt(n), 1)[:, None] for x, n in ((xs, n1), (others, n2))]
    short = [x.astype(np.float32) for x in unit]
    ends = [np.searchsorted(other_ids, ids, side) for side in ("left", "right")]  # where a vector's own id is

    def shortlist(some: np.ndarray, mine: np.ndarray, theirs: np.ndarray, slack: float) -> np.ndarray:
        """Which others may be among the k nearest of some vectors, given their unit vectors."""
        near = mine[some] @ theirs.T
        near[:, n2 == 0] = -np.inf
        near[n1[some] == 0] = -np.inf
        n = ends[1][some] - ends[0][some]
        same = np.repeat(np.arange(len(some)), n), np.repeat(ends[1][some] - np.cumsum(n), n) + np.arange(n.sum())
        near[same] = -np.inf
        rows, taken = np.arange(len(near)), []
        for _ in range(min(k, near.shape[1])):
            best = near.argmax(axis=1)
            taken.append((best, near[rows, best]))
            near[rows, best] = -np.inf
        for best, value in taken:
            near[rows, best] = value
        maybe = near >= (taken[-1][1] - near.dtype.type(slack))[:, None]
        maybe[same] = False
        return maybe

    out = []
    step = max(1, 2**22 // len(others))
    for at in range(0, len(xs), step):
        some = np.arange(at, min(at + step, len(xs)))
        maybe = shortlist(some, *short, SHORT_SLACK * (xs.shape[1] + 8))
        crowded = np.flatnonzero(np.count_nonzero(maybe, axis=1) > CROWDED)
        if len(crowded):
            maybe[crowded] = shortlist(some[crowded], *unit, SLACK)
        r, c = np.nonzero(maybe)
        dot = np.zeros(len(r))
        for d in range(xs.shape[1]):
            dot += xs[at + r, d] * others[c, d]
        norms = np.sqrt(n1[at + r] * n2[c])
        cosine = np.where(norms > 0, np.clip(dot / np.where(norms > 0, norms, 1), -1, 1), -np.inf)
        best = np.lexsort((other_ids[c], -cosine, r))
        r, c, cosine = r[best], c[best], cosine[best]
        kept = np.arange(len(r)) - np.searchsorted(r, r) < k
        out.append((ids[at + r[kept]], other_ids[c[kept]], cosine[kept]))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def knn_edges(vectors: DataFrame, k: int = 2) -> DataFrame:
    """Each vector to its k nearest by cosine (ties by vec_id): all pairs, as matrix products of tiles, and the nearest of all
    tiles. Vectors that are null, zero or not finite have no cosine and come last."""
    v = vectors.select("vec_id", "embedding")
    n = v.count()
    blocks = max(1, -(-n // BLOCK), min(4, n // LEAST_BLOCK))
    numbers = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    block = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")
    both = v.select(block.alias("i"), numbers.alias("j"), F.lit(True).alias("from_here"), "vec_id", "embedding").union(v.select(numbers.alias("i"), block.alias("j"), F.lit(False), "vec_id", "embedding"))

    def tile(rows: pa.Table) -> pa.Table:
        x, ids, here = rows["embedding"].combine_chunks(), rows["vec_id"].to_numpy(), rows["from_here"].to_numpy()
        width = max(pc.max(pc.list_value_length(x)).as_py() or 0, 1)
        whole = np.zeros((len(ids), width))
        given = ~x.is_null().to_numpy(zero_copy_only=False)
        whole[given] = x.drop_null().flatten().to_numpy(zero_copy_only=False).astype(float).reshape(-1, width)
        whole[~np.isfinite(whole).all(axis=1)] = 0
        if here.all() or not here.any():
            found = (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))
        else:
            found = nearest_of_tile(ids[here], whole[here], ids[~here], whole[~here], k)
        return pa.table([pa.array(found[0], pa.int64()), pa.array(found[1], pa.int64()), pa.array(found[2], pa.float64())], ["src", "dst", "cosine"])

    best = Window.partitionBy("src").orderBy(F.desc("cosine"), "dst")
    found = both.groupBy("i", "j").applyInArrow(tile, "src long, dst long, cosine double")
    return found.withColumn("r", F.row_number().over(best)).where(F.col("r") <= k).select("src", "dst")


def survivors(edges: DataFrame, last: int) -> DataFrame:
    """(node): the nodes of the last snapshot."""
    final = edges.where(F.col("snap") == last)
    return final.select(F.col("src").alias("node")).union(final.select(F.col("dst").alias("node"))).distinct()


def restrict_to_survivors(edges: DataFrame, last: int) -> DataFrame:
    """Links whose two ends exist in the last snapshot."""
    alive = survivors(edges, last)
    return edges.join(alive.withColumnRenamed("node", "src"), "src", "left_semi").join(alive.withColumnRenamed("node", "dst"), "dst", "left_semi").select(*EDGE)


def snapshot_nodes(edges: DataFrame) -> DataFrame:
    """(snap, node): the nodes that have a link in a snapshot."""
    return edges.select("snap", F.col("src").alias("node")).union(edges.select("snap", F.col("dst").alias("node"))).distinct()


def describe(edges: DataFrame) -> DataFrame:
    """(snap, n_nodes, n_edges)."""
    nodes = snapshot_nodes(edges).groupBy("snap").agg(F.count("*").alias("n_nodes"))
    return nodes.join(edges.groupBy("snap").agg(F.count("*").alias("n_edges")), "snap")


def degrees(edges: DataFrame) -> DataFrame:
    """(snap, node, out_deg, in_deg): a node without out-links dangles, one without in-links is a source."""
    out = edges.groupBy("snap", F.col("src").alias("node")).agg(F.count("*").alias("out_deg"))
    into = edges.groupBy("snap", F.col("dst").alias("node")).agg(F.count("*").alias("in_deg"))
    zero = F.lit(0).cast("long")
    return out.join(into, ["snap", "node"], "full_outer").select("snap", "node", F.coalesce("out_deg", zero).alias("out_deg"), F.coalesce("in_deg", zero).alias("in_deg"))


def encode(nodes: DataFrame) -> DataFrame:
    """(node, nid): dense numbers in the order of the names; each range of names counts its own, and only the ranges' sizes
    meet on the driver."""
    from pyspark import TaskContext

    def number(batches):
        import pyarrow as pa

        at, part = 0, TaskContext.get().partitionId()
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([part] * len(b), pa.int32()), pa.array(range(at, at + len(b)), pa.int64())], ["node", "part", "at"])
            at += len(b)

    from linkrisk.plans.lineage import cut

    local = cut(nodes.select("node").distinct().repartitionByRange("node").sortWithinPartitions("node").mapInArrow(number, "node string, part int, at long"), "node-numbers")
    first, total = {}, 0
    for r in sorted(local.groupBy("part").agg(F.count("*").alias("n")).collect(), key=lambda r: r["part"]):
        first[r["part"]], total = total, total + r["n"]
    start = F.create_map(*[F.lit(x) for kv in first.items() for x in kv])[F.col("part")] if first else F.lit(0)
    return local.select("node", (start + F.col("at")).cast("long").alias("nid"))
