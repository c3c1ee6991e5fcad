"""Strongly connected components, the core, and its peeling.

Nodes without in- or out-links are trimmed first. While the rest is larger than one task should hold, colours are spread
forwards (least name wins) and matched backwards; what remains then is solved by a linear-time search in one task.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkrisk.plans.lineage import cut

#: Links that one task solves.
LOCAL_EDGES = 2_000_000


def tarjan(n: int, heads: list[list[int]]) -> list[int]:
    """Component number of each of n nodes, without recursion."""
    index, low, comp = [-1] * n, [0] * n, [-1] * n
    on, stack, count, found = [False] * n, [], 0, 0
    for root in range(n):
        if index[root] >= 0:
            continue
        work = [(root, 0)]
        while work:
            v, i = work.pop()
            if i == 0:
                index[v] = low[v] = count
                count += 1
                stack.append(v)
                on[v] = True
            down = False
            for j in range(i, len(heads[v])):
                u = heads[v][j]
                if index[u] < 0:
                    work += [(v, j + 1), (u, 0)]
                    down = True
                    break
                if on[u]:
                    low[v] = min(low[v], index[u])
            if down:
                continue
            if low[v] == index[v]:
                while True:
                    u = stack.pop()
                    on[u] = False
                    comp[u] = found
                    if u == v:
                        break
                found += 1
            if work:
                low[work[-1][0]] = min(low[work[-1][0]], low[v])
    return comp


def _components_of(e: pd.DataFrame) -> pd.DataFrame:
    """(node, comp) of the links of a small graph; comp is the least node of a component."""
    names = pd.unique(pd.concat([e["src"], e["dst"]]))
    place = {x: i for i, x in enumerate(names)}
    heads: list[list[int]] = [[] for _ in names]
    for a, b in zip(e["src"], e["dst"], strict=True):
        heads[place[a]].append(place[b])
    out = pd.DataFrame({"node": names, "c": tarjan(len(names), heads)})
    out["comp"] = out.groupby("c")["node"].transform("min")
    return out[["node", "comp"]]


def _solve(edges: DataFrame, kind: str) -> DataFrame:
    """(node, comp) of a small graph in one task."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = [b for b in batches if len(b)]
        if parts:
            yield _components_of(pd.concat(parts))

    return edges.select("src", "dst").coalesce(1).mapInPandas(run, f"node {kind}, comp {kind}")


def components(edges: DataFrame, local_edges: int = LOCAL_EDGES) -> DataFrame:
    """(node, comp) for every node of edges (src, dst); comp is the least node of the strongly connected component."""
    kind = edges.schema["src"].dataType.simpleString()
    nodes = edges.select(F.col("src").alias("node")).union(edges.select(F.col("dst").alias("node"))).distinct()
    live = cut(edges.select("src", "dst").where("src <> dst").distinct(), "scc-links")
    solved: list[DataFrame] = []
    while (n := live.count()) > 0:
        trimmed = cut(live.join(live.select(F.col("dst").alias("src")).distinct(), "src", "left_semi").join(live.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst"), "scc-links")
        if (m := trimmed.count()) <= local_edges:
            solved.append(cut(_solve(trimmed, kind), "scc-part"))
            break
        if m < n:
            live = trimmed
            continue
        done = _colour_round(trimmed)
        solved.append(done)
        gone = done.select(F.col("node").alias("src"))
        live = cut(trimmed.join(gone, "src", "left_anti").join(gone.withColumnRenamed("src", "dst"), "dst", "left_anti").select("src", "dst"), "scc-links")
    found = None
    for s in solved:
        found = s if found is None else found.unionByName(s)
    if found is None:
        return nodes.withColumn("comp", F.col("node"))
    return nodes.join(found, "node", "left").select("node", F.coalesce("comp", "node").alias("comp"))


def _colour_round(edges: DataFrame) -> DataFrame:
    """Components that contain the least node that reaches them: that node's colour spreads forwards, and those of its colour
    that also reach it backwards are its component."""
    nodes = edges.select(F.col("src").alias("node")).union(edges.select(F.col("dst").alias("node"))).distinct()
    colour = cut(nodes.withColumn("colour", F.col("node")), "colours")
    while True:
        got = edges.join(colour.withColumnRenamed("node", "src"), "src").groupBy(F.col("dst").alias("node")).agg(F.min("colour").alias("low"))
        new = cut(colour.join(got, "node", "left").select("node", F.least("colour", F.coalesce("low", "colour")).alias("colour"), (F.col("low") < F.col("colour")).alias("moved")), "colours")
        moved = new.where("moved").limit(1).count()
        colour = new.select("node", "colour")
        if not moved:
            break
    inside = cut(edges.join(colour.withColumnRenamed("node", "src"), "src").join(colour.select(F.col("node").alias("dst"), F.col("colour").alias("c2")), "dst").where("colour = c2").select("src", "dst", "colour"), "one-colour-links")
    found = cut(colour.where("node = colour").select("node", F.col("node").alias("comp")), "scc-part")
    front = found
    while True:
        back = front.select(F.col("node").alias("dst"), "comp").join(inside, "dst").where("comp = colour").select(F.col("src").alias("node"), "comp").distinct()
        front = cut(back.join(found, "node", "left_anti"), "scc-front")
        if not front.limit(1).count():
            return found
        found = cut(found.unionByName(front), "scc-part")


def sizes(comp: DataFrame) -> DataFrame:
    """(comp, size)."""
    return comp.groupBy("comp").agg(F.count("*").alias("size"))


def core(comp: DataFrame) -> DataFrame:
    """(node) of the largest component; of equals the one with the least name."""
    best = sizes(comp).orderBy(F.desc("size"), "comp").limit(1)
    return comp.join(F.broadcast(best), "comp", "left_semi").select("node")


def large(comp: DataFrame, min_size: int) -> DataFrame:
    """(node, comp, size) of components over min_size nodes, without the core."""
    s = sizes(comp)
    best = s.orderBy(F.desc("size"), "comp").limit(1)
    return comp.join(s.where(F.col("size") > min_size).join(F.broadcast(best), "comp", "left_anti"), "comp").select("node", "comp", "size")


def peel(edges: DataFrame, rounds: int = 9, min_size: int = 100, prune: str = "once", first_degree: int = 2, local_edges: int = LOCAL_EDGES) -> DataFrame:
    """(round, node, comp, size): large components outside the core (round 0), and those that appear when the core is pruned of
    nodes of small degree and decomposed again, with a threshold that rises by one each round. prune="fixpoint" prunes until
    no small degree is left. A graph of at most local_edges links goes through all rounds in one task, by the same rules."""
    live = cut(edges.select("src", "dst").where("src <> dst").distinct(), "peel-links")
    if live.count() <= local_edges:
        return _peel_in_one_task(live, rounds, min_size, prune, first_degree)
    comp = cut(components(live, local_edges), "scc")
    out = large(comp, min_size).withColumn("round", F.lit(0))
    for i in range(rounds):
        inner = core(comp)
        live = cut(_inside(live, inner), "core-links")
        while True:
            degree = live.select(F.col("src").alias("node")).unionAll(live.select(F.col("dst").alias("node"))).groupBy("node").agg(F.count("*").alias("d"))
            kept = cut(degree.where(F.col("d") >= first_degree + i).select("node"), "core-nodes")
            before = live.count()
            live = cut(_inside(live, kept), "core-links")
            if prune == "once" or live.count() == before:
                break
        if not live.limit(1).count():
            break
        comp = cut(components(live, local_edges), "scc")
        out = out.unionByName(large(comp, min_size).withColumn("round", F.lit(i + 1)))
    return out.select("round", "node", "comp", "size")


def _peel_in_one_task(edges: DataFrame, rounds: int, min_size: int, prune: str, first_degree: int) -> DataFrame:
    kind = edges.schema["src"].dataType.simpleString()

    def between(links: pd.DataFrame, nodes: pd.Index | pd.Series) -> pd.DataFrame:
        return links[links["src"].isin(nodes) & links["dst"].isin(nodes)]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = [b for b in batches if len(b)]
        live = pd.concat(parts) if parts else pd.DataFrame()
        for i in range(rounds + 1):
            if not len(live):
                return
            comp = _components_of(live)
            comp["size"] = comp.groupby("comp")["node"].transform("size")
            best = comp.sort_values(["size", "comp"], ascending=[False, True])["comp"].iloc[0]
            yield comp[(comp["size"] > min_size) & (comp["comp"] != best)].assign(round=i)[["round", "node", "comp", "size"]]
            live = between(live, comp["node"][comp["comp"] == best])
            while True:
                degree = pd.concat([live["src"], live["dst"]]).value_counts()
                before, live = len(live), between(live, degree.index[degree >= first_degree + i])
                if prune == "once" or len(live) == before:
                    break

    return edges.coalesce(1).mapInPandas(run, f"round int, node {kind}, comp {kind}, size long")


def _inside(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    return edges.join(nodes.withColumnRenamed("node", "src"), "src", "left_semi").join(nodes.withColumnRenamed("node", "dst"), "dst", "left_semi").select("src", "dst")
