"""Connected components by contraction: every node hooks onto its least neighbour, trees are flattened, edges are relabelled
and the few that still cross are contracted again. Tables are written between rounds, so joins start from plain exchanges
(which the adaptive engine splits where a key is hot) and nothing is lost with an executor."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkrisk.plans.lineage import cut


def connected_components(edges: DataFrame) -> DataFrame:
    """(node, component) for the nodes of edges (a, b): component is the least node that can be reached. Loops and repeated
    edges change nothing; no edges give no rows."""
    nodes = edges.select(F.col("a").alias("node")).union(edges.select(F.col("b").alias("node"))).distinct()
    live = cut(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    steps: list[DataFrame] = []
    while live.limit(1).count():
        both = live.select(F.col("a").alias("node"), F.col("b").alias("other")).union(live.select(F.col("b").alias("node"), F.col("a").alias("other")))
        hook = cut(both.groupBy("node").agg(F.min("other").alias("other")).select("node", F.least("node", "other").alias("to")), "hooks")
        deep = True
        while deep:  # until every node points to a root; the path halves each time
            up = hook.select(F.col("node").alias("to"), F.col("to").alias("up"))
            jumped = cut(hook.join(up, "to").select("node", F.col("up").alias("to"), (F.col("up") != F.col("to")).alias("moved")), "hooks")
            deep = bool(jumped.where("moved").limit(1).count())
            hook = jumped.select("node", "to")
        steps.append(hook)
        for end in ("a", "b"):
            live = cut(live.join(hook.withColumnRenamed("node", end), end).drop(end).withColumnRenamed("to", end), "edges")
        live = cut(live.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    labels = nodes.withColumn("component", F.col("node"))
    for hook in steps:
        labels = cut(labels, "labels").join(hook.withColumnRenamed("node", "component"), "component", "left").select("node", F.coalesce("to", "component").alias("component"))
    return labels
