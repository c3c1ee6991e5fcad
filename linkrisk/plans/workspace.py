"""The steps of one stand-in graph, each computed once a session and kept as a table on shared storage."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkrisk.operators import features as feat
from linkrisk.operators import graphs, hijack, labels, neighbors, rank, scc, seeds, trust
from linkrisk.plans.lineage import cut
from linkrisk.sources.tables import scan

GRAPHS = ("trade", "handoff", "web")
LAST = 2
#: Growth thresholds of the two intervals, as published.
EPS = (4, 3)
#: Scores run to their fixed point: the L1 change of a round below 1e-6 for each vector, which takes about 90 rounds.
TO_FIXED_POINT = rank.RankConfig(iters=200, tol=1e-6, check_every=10, local_links=2_000_000, numbered_links=24_000_000)
_KEPT: dict[tuple, DataFrame] = {}


def forget() -> None:
    """Steps are computed anew from here on; their files go with the application."""
    _KEPT.clear()


def files_state(spark: SparkSession, sf_dir: str) -> int:
    """A number that changes when the files below a folder of tables do."""
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/*")
    found = path.getFileSystem(spark._jsc.hadoopConfiguration()).globStatus(path)
    return hash(tuple(sorted((str(f.getPath()), f.getLen(), f.getModificationTime()) for f in found or ())))


class Workspace:
    """edges, nodes, seeds, scores, trust, features, spam counts and labels of a graph over one set of tables."""

    def __init__(self, spark: SparkSession, sf_dir: str, graph: str, config: rank.RankConfig = TO_FIXED_POINT):
        self.spark, self.dir, self.graph, self.config = spark, sf_dir, graph, config
        self.state = files_state(spark, sf_dir)

    def table(self, name: str) -> DataFrame:
        return scan(self.spark, self.dir, name)

    def _once(self, step: str, make: Callable[[], DataFrame]) -> DataFrame:
        key = (self.spark.sparkContext.applicationId, id(self.spark), self.dir, self.state, self.graph, self.config, step)
        if key not in _KEPT:
            _KEPT[key] = cut(make(), f"{self.graph}-{step}")
        return _KEPT[key]

    def raw_edges(self) -> DataFrame:
        make = {"trade": lambda: graphs.trade_edges(self.table("orders"), self.table("lineitem")), "handoff": lambda: graphs.handoff_edges(self.table("events")), "web": lambda: graphs.web_edges(self.table("pages"))}
        return self._once("raw-edges", make[self.graph])

    def edges(self) -> DataFrame:
        return self._once("edges", lambda: graphs.restrict_to_survivors(self.raw_edges(), LAST))

    def nodes(self) -> DataFrame:
        """The nodes of each filtered snapshot: those that have a link there."""
        return self._once("nodes", lambda: graphs.snapshot_nodes(self.edges()))

    def seeds(self) -> DataFrame:
        return self._once("seeds", lambda: seeds.resolve(*self._seed_rules()))

    def _seed_rules(self) -> tuple[DataFrame, DataFrame]:
        nodes = self.nodes()
        if self.graph == "web":
            return seeds.by_suffix(nodes, [".org"]), self.spam_by_structure()
        if self.graph == "trade":
            c = self.table("customer").withColumn("node", F.concat(F.lit("C"), F.col("c_custkey").cast("string")))
            bad = seeds.by_predicate(c, "c_mktsegment = 'HOUSEHOLD' and c_custkey % 2 = 0")
            good = seeds.by_predicate(c, "c_mktsegment = 'BUILDING' and c_acctbal > 8000")
        else:
            e = graphs_first_block(self.table("events"))
            users = e.groupBy("user_id").agg((F.count_if(F.col("event_type") == "error") / F.count("*")).alias("errors"), (F.count_if(F.col("event_type") == "purchase") / F.count("*")).alias("purchases"))
            ranks = users.select(F.concat(F.lit("U"), F.col("user_id").cast("string")).alias("node"), F.row_number().over(Window.orderBy(F.desc("errors"), "user_id")).alias("by_errors"), F.row_number().over(Window.orderBy(F.desc("purchases"), "user_id")).alias("by_purchases"), F.count("*").over(Window.partitionBy()).alias("n"))
            bad, good = ranks.where("by_errors * 10 <= n + 9"), ranks.where("by_purchases * 20 <= n + 19")
        inside = [nodes.join(s.select("node"), "node", "left_semi") for s in (good, bad)]
        return inside[0], inside[1]

    def spam_by_structure(self, rounds: int = 9, min_size: int = 100) -> DataFrame:
        """(snap, node): keyword hosts, and members of the large strongly connected components around the core and inside it,
        snapshot by snapshot."""
        found = []
        for t in range(LAST + 1):
            links = self.edges().where(F.col("snap") == t).select("src", "dst")
            found.append(scc.peel(links, rounds, min_size).select(F.lit(t).alias("snap"), "node"))
        return seeds.spam(seeds.by_keyword(self.nodes()), found)

    def scores(self) -> DataFrame:
        return self._once("scores", lambda: rank.all_scores(self.edges(), self.nodes(), self.seeds(), self.config))

    def trust(self) -> DataFrame:
        return self._once("trust", lambda: trust.relative_trust(self.scores()))

    def enriched(self) -> DataFrame:
        return self._once("enriched", lambda: neighbors.enrich(self.edges(), self.trust()))

    def features(self, lam: float = 11.0) -> DataFrame:
        """Raw values of the 17 inputs, with has_witness."""
        return self._once(f"features-{lam:g}", lambda: hijack.score(feat.assemble(self.trust(), neighbors.out_features(self.enriched()), neighbors.in_features(self.enriched())), lam))

    def scaled(self) -> DataFrame:
        return self._once("scaled", lambda: feat.min_max(feat.log_transform(self.features())))

    def spam_counts(self) -> DataFrame:
        return self._once("spam-counts", lambda: labels.spam_out(self.edges(), self.trust()))

    def growth(self, t0: int) -> DataFrame:
        return self._once(f"growth-{t0}", lambda: labels.growth(self.spam_counts(), labels.population(self.edges(), self.spam_counts(), t0), t0))

    def labelled(self, t0: int, eps: int | None = None, strict: bool = False) -> DataFrame:
        return labels.emitters(self.growth(t0), EPS[t0] if eps is None else eps, strict)

    def training(self, t0: int, eps: int | None = None) -> DataFrame:
        """Scaled inputs of snapshot t0 with the labels of t0 -> t0+1; the second interval is balanced as published."""
        from linkrisk.operators.learn import balance_negatives

        rows = self.scaled().where(F.col("snap") == t0).join(self.labelled(t0, eps).select("node", "y"), "node")
        return rows if t0 == 0 else balance_negatives(rows)


def graphs_first_block(events: DataFrame, days: int = 10) -> DataFrame:
    return events.where(F.dayofmonth("ts") <= days)
