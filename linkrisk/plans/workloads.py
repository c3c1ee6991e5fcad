"""The experiment workloads on the stand-in graphs, with their SQL twins. Scores are reported as score*N; doubles are rounded
to six places."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrisk.operators import analysis, graphs, hijack, labels, learn, metrics, rank, scc, seeds, trust
from linkrisk.operators import features as feat
from linkrisk.operators.learn import LearnerConfig
from linkrisk.plans import duck
from linkrisk.plans.lineage import cut
from linkrisk.plans.workspace import EPS, GRAPHS, TO_FIXED_POINT, Workspace
from linkrisk.sources.tables import scan

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
#: The published settings of the two intervals.
SETTINGS = (LearnerConfig("All", "PA1", 0.001, 30), LearnerConfig("All", "PA1", 0.01, 150))


def rounded(df: DataFrame, places: int = 6) -> DataFrame:
    return df.select(*[(F.round(f.name, places) + F.lit(0.0)).alias(f.name) if f.dataType.simpleString() == "double" else F.col(f.name) for f in df.schema])


def add(name: str, make: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = lambda spark, sf_dir: rounded(make(spark, sf_dir))
    if sql:
        ORACLES[name] = sql


def on(graph: str, name: str, make: Callable[[Workspace], DataFrame], select: str | None = None, upto: str | None = None) -> None:
    add(f"{name}_{graph}", lambda spark, sf_dir: make(Workspace(spark, sf_dir, graph)), duck.query(graph, select, upto) if select else None)


def _r(expression: str, name: str) -> str:
    return f"round({expression}, 6) + 0.0 {name}"


#: (interval, growth threshold): the published thresholds, and any growth at all.
SEVERAL = tuple((t, e) for t in (0, 1) for e in (EPS[t], 1))
KINDS = "(" + " union all ".join(f"select {t}::int t0, {e}::int eps" for t, e in SEVERAL) + ")"
EMITTERS = f"(select k.t0 snap, k.eps, n.node from {KINDS} k join (select * from grown0 union all select * from grown1) n on n.t0 = k.t0 and n.growth >= k.eps)"


def _stack(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def _per_interval(w: Workspace, measure: Callable[[int, DataFrame], DataFrame]) -> DataFrame:
    """A measure of the trust that emitters have in the first snapshot of their interval."""
    return _stack([measure(t, w.trust().where(F.col("snap") == t).join(w.labelled(t, e).where("y = 1").select("node"), "node", "left_semi")).withColumn("eps", F.lit(e)) for t, e in SEVERAL])


def _score(column: str) -> Callable[[Workspace], DataFrame]:
    return lambda w: w.scores().select("snap", "node", (F.col(column) * F.col("n_nodes")).alias(column))


for g in GRAPHS:
    on(g, "snapshot_sizes", lambda w: graphs.describe(w.edges()), "select snap, (select count(*) from seen s where s.snap = e.snap) n_nodes, count(*) n_edges from edges e group by snap")
    on(g, "seed_sizes", lambda w: seeds.sizes(w.seeds()), "select snap, 'white' kind, count(*) n from good group by snap union all select snap, 'spam', count(*) from bad group by snap", "sizes")
    for column, name in (("pr", "pagerank"), ("white", "white"), ("spam", "spam")):
        on(g, name, _score(column), f"select snap, node, {_r(f'{column} * n_nodes', column)} from trust", "trust")
    on(g, "relative_trust", lambda w: trust.classify(w.trust()).select("snap", "node", "rt", "trust"), f"select snap, node, {_r('rt', 'rt')}, case when rt > 0 then 'normal' when rt < 0 then 'spam' else 'neutral' end trust from trust", "trust")
    on(g, "trust_without_delta", lambda w: trust.relative_trust(w.scores(), correct=False).select("snap", "node", "rt"), f"select snap, node, {_r('case when rt = 0 and white = 0 and spam = 0 then 0 when n_white = 0 or n_spam = 0 then 0 else rt0 + ln(n_white) - ln(n_spam) end', 'rt')} from (select t.*, t.rt rt0 from trust t)", "trust")
    on(g, "degrees", lambda w: graphs.degrees(w.edges()), "select snap, node, (select count(*) from edges e where e.snap = s.snap and e.src = s.node) out_deg, (select count(*) from edges e where e.snap = s.snap and e.dst = s.node) in_deg from seen s")
    for side, table in (("o", "outs"), ("i", "ins")):
        cols = [c for c in feat.FEATURES if c.startswith(f"{side}_")]
        nonzero = " + ".join(c for c in cols if c.endswith("_n"))
        on(g, "out_features" if side == "o" else "in_features", lambda w, cols=cols, nonzero=nonzero: w.features().where(f"{nonzero} > 0").select("snap", "node", *[F.col(c) for c in cols]), f"select snap, node, {', '.join(c if c.endswith('_n') else _r(c, c) for c in cols)} from {table}", "ins")
    on(g, "hijack_candidates", lambda w: hijack.candidates(w.features()), "select snap, node from feat where rt >= 0 and has_witness", "feat")
    on(g, "hijack_score", lambda w: w.features().where("hijack > 0").select("snap", "node", "hijack"), f"select snap, node, {_r('hijack', 'hijack')} from feat where hijack > 0", "feat")
    on(g, "witness_edges", lambda w: hijack.witness_edges(w.enriched()), "select snap, src node, dst witness from enriched where rt_dst < 0 and white_dst < white_src and spam_dst > spam_src", "enriched")
    grown = "(select * from grown0 union all select * from grown1)"
    eps = f"case t0 when 0 then {EPS[0]} else {EPS[1]} end"
    up = "sum(case when growth > 0 then growth else 0 end)"
    on(g, "growth", lambda w: w.growth(0).unionByName(w.growth(1)), f"select t0, node, n_before, n_after, growth from {grown}")
    on(g, "growth_histogram", lambda w: analysis.growth_histogram(w.growth(0).unionByName(w.growth(1))), f"select t0, growth, count(*) n_nodes, floor(log2(growth) + 1e-9)::bigint log2_bin from {grown} where growth > 0 group by t0, growth")
    on(g, "growth_classes", lambda w: labels.growth_table(w.labelled(0).unionByName(w.labelled(1))), f"select t0, count(*) filter (growth > 0) grown, count(*) filter (growth <= 0) unchanged_or_shrunk, count(*) filter (growth >= {eps}) emitters from {grown} group by t0")
    on(g, "growth_classes_strict", lambda w: labels.growth_table(w.labelled(0, strict=True).unionByName(w.labelled(1, strict=True))), f"select t0, count(*) filter (growth > 0) grown, count(*) filter (growth <= 0) unchanged_or_shrunk, count(*) filter (growth > {eps}) emitters from {grown} group by t0")
    on(g, "growth_classes_any", lambda w: labels.growth_table(w.labelled(0, 1).unionByName(w.labelled(1, 1))), f"select t0, count(*) filter (growth > 0) grown, count(*) filter (growth <= 0) unchanged_or_shrunk, count(*) filter (growth >= 1) emitters from {grown} group by t0")
    on(g, "emitter_link_share", lambda w: labels.emitter_link_share(w.labelled(0).unionByName(w.labelled(1))), f"select t0, {up}::bigint new_links, sum(case when growth >= {eps} then greatest(growth, 0) else 0 end)::bigint emitter_links, {_r(f'case when {up} > 0 then sum(case when growth >= {eps} then greatest(growth, 0) else 0 end) / {up} end', 'share')} from {grown} group by t0")
    on(g, "rt_histogram", lambda w: analysis.trust_histogram(w.trust()), "select snap, floor(rt + 0.5)::bigint bin, count(*) n from trust group by all", "trust")
    on(g, "rt_histogram_emitters", lambda w: _per_interval(w, lambda t, found: analysis.trust_histogram(found)), f"select eps, snap, floor(rt + 0.5)::bigint bin, count(*) n from trust join {EMITTERS} using (snap, node) group by all")
    shares = ", ".join(_r(f"count(*) filter (rt {op} 0) / count(*)", n) for n, op in (("above", ">"), ("below", "<"), ("zero", "=")))
    on(g, "rt_shares", lambda w: analysis.trust_shares(w.trust()), f"select snap, count(*) n, {shares} from trust group by snap", "trust")
    on(g, "rt_shares_emitters", lambda w: _per_interval(w, lambda t, found: analysis.trust_shares(found)), f"select eps, snap, count(*) n, {shares} from trust join {EMITTERS} using (snap, node) group by eps, snap")
    on(g, "emitter_persistence", lambda w: labels.persistence(w.growth(0), w.growth(1)), "select count(*) n_grown, count(*) filter (b.growth = 0) kept, count(*) filter (b.growth > 0) added, count(*) filter (b.growth < 0) lost from grown0 a join grown1 b using (node) where a.growth > 0")
    on(g, "spamout_vs_pr", lambda w: _stack([analysis.spamout_vs_pr(w.features().where(F.col("snap") == t), w.labelled(t)).withColumn("snap", F.lit(t)) for t in (0, 1)]), f"select snap, case when o_s_n > 0 then floor(log2(o_s_n) + 1e-9) else -1 end::bigint spam_out_bin, floor(log2(greatest(pr * n_nodes, 1e-9)) + 1e-6)::bigint pr_bin, growth >= {eps} emitter, count(*) n from feat f join {grown} n on n.node = f.node and n.t0 = f.snap group by all")
    on(g, "top_emitters", lambda w: _stack([analysis.top_emitters(w.labelled(t, 1)).withColumn("t0", F.lit(t)) for t in (0, 1)]), f"select t0, node, growth, n_before, n_after from (select *, row_number() over (partition by t0 order by growth desc, node) r from {grown} where growth >= 1) where r <= 20")
    on(g, "cumulative_share", lambda w: _stack([analysis.cumulative_share(w.growth(t)).withColumn("t0", F.lit(t)) for t in (0, 1)]), f"select t0, growth, n_nodes, {_r('sum(n_nodes) over (partition by t0 order by growth desc) / sum(n_nodes) over (partition by t0)', 'share_nodes')}, {_r('sum(growth * n_nodes) over (partition by t0 order by growth desc) / sum(growth * n_nodes) over (partition by t0)', 'share_links')} from (select t0, growth, count(*) n_nodes from {grown} where growth > 0 group by t0, growth)")
    on(g, "random_selection", lambda w: _stack([metrics.random_selection(w.labelled(t, e)).withColumn("t0", F.lit(t)).withColumn("eps", F.lit(e)) for t, e in SEVERAL]), f"select t0, eps, {_r('p', 'prevalence')}, round(p, 6) + 0.0 as \"precision\", 0.5::double recall, {_r('2 * p * 0.5 / (p + 0.5)', 'f1')} from (select k.t0, k.eps, avg(case when growth >= k.eps then 1.0::double else 0 end) p from {KINDS} k join {grown} n on n.t0 = k.t0 group by all)")

on("trade", "growth_decomposition", lambda w: labels.decomposition(w.edges(), w.trust(), 0), """select coalesce(a.src, b.src) node,
  sum(case when a.src is null then b.bad else 0 end)::bigint new_links, sum(case when b.src is null then -a.bad else 0 end)::bigint vanished_links,
  sum(case when a.src is not null and b.src is not null then b.bad - a.bad else 0 end)::bigint flipped_links
  from (select src, dst, case when rt_dst < 0 then 1 else 0 end bad from enriched where snap = 0) a
  full join (select src, dst, case when rt_dst < 0 then 1 else 0 end bad from enriched where snap = 1) b on a.src = b.src and a.dst = b.dst group by all""")  # fmt: skip


def _hijacked(w: Workspace) -> DataFrame:
    e = w.table("events").where(F.dayofmonth("ts") <= 10).groupBy("user_id").agg(F.count("*").alias("n"))
    middle = e.agg(F.percentile("n", 0.5).alias("middle"))
    return e.join(F.broadcast(middle)).select(F.concat(F.lit("U"), F.col("user_id").cast("string")).alias("node"), (F.col("n") >= F.col("middle")).alias("is_hijacked"))


def _lambda_sweep(w: Workspace, k: int) -> DataFrame:
    return hijack.tune_lambda(w.features().where("snap = 0"), _hijacked(w), k=k)


def _hijack_chosen(w: Workspace) -> DataFrame:
    """Hijack scores of all snapshots with the lambda whose precision is best."""
    lam = hijack.best_lambda(_lambda_sweep(w, 20))
    return w.features(float(lam)).where("hijack > 0").select("snap", "node", "hijack", F.lit(lam).alias("lam"))


def _sweep_sql(k: int) -> str:
    return f"""select lam, round(avg(case when is_hijacked then 1.0::double else 0 end), 6) + 0.0 as precision from (
  select lam, is_hijacked, row_number() over (partition by lam order by h desc, node) r from (
    select lam, node, is_hijacked, case when rt >= 0 and has_witness then o_w_sum / (o_w_n + lam::double) * (o_s_sum / (o_s_n + lam::double)) else 0 end h
    from feat join (select 'U' || user_id node, n >= median(n) over () is_hijacked from (select user_id, count(*) n from events where day(ts) <= 10 group by user_id)) using (node),
    (select unnest(range(1, 102, 10))::int lam) where snap = 0)) where r <= {k} group by lam"""


for k, name in ((20, "lambda_sweep"), (200, "lambda_sweep_top200")):  # the published k, and one below the small tables' size
    on("handoff", name, lambda w, k=k: _lambda_sweep(w, k), _sweep_sql(k), "feat")
on("handoff", "hijack_chosen_lambda", _hijack_chosen, f"""select snap, node, {_r('o_w_sum / (o_w_n + lam::double) * (o_s_sum / (o_s_n + lam::double))', 'hijack')}, lam from feat,
  (select lam from ({_sweep_sql(20)}) order by "precision" desc, lam limit 1) where rt >= 0 and has_witness and o_w_sum * o_s_sum > 0""", "feat")  # fmt: skip


def _scaled_sql(graph: str) -> str:
    size = "(n_nodes::double * n_nodes)"
    logs = {"pr": "ln(greatest(pr, 1e-3 / n_nodes))", "white": f"ln(greatest(white, 1e-3 * greatest(n_white, 1) / {size}))", "spam": f"ln(greatest(spam, 1e-3 * greatest(n_spam, 1) / {size}))"}
    logged = ", ".join(f"{logs.get(c) or (f'ln(1 + {c})' if c[:2] in ('o_', 'i_') else c)} {c}" for c in feat.FEATURES)
    scaled = ", ".join(_r(f"coalesce(({c} - min({c}) over (partition by snap)) / nullif(max({c}) over (partition by snap) - min({c}) over (partition by snap), 0), 0)", c) for c in feat.FEATURES)
    return duck.query(graph, f"select snap, node, {scaled} from (select snap, node, {logged} from feat)", "feat")


for g in GRAPHS:
    add(f"features_{g}", lambda spark, sf_dir, g=g: Workspace(spark, sf_dir, g).scaled().select("snap", "node", *feat.FEATURES), _scaled_sql(g))


def _cv(t0: int, configs: list[LearnerConfig]) -> Query:
    return lambda spark, sf_dir: metrics.over_folds(learn.cross_validate(Workspace(spark, sf_dir, "trade").training(t0), configs), ["config"])


def _masked(t0: int) -> list[LearnerConfig]:
    s = SETTINGS[t0]
    return [LearnerConfig(feat.mask_name(d), s.algo, s.c, s.epochs, d) for d in feat.ABLATIONS]


for t in (0, 1):
    add(f"cv_metrics_t{t}", lambda spark, sf_dir, t=t: learn.cross_validate(Workspace(spark, sf_dir, "trade").training(t), [SETTINGS[t]]))
    add(f"ablation_t{t}", _cv(t, _masked(t)))
    add(f"ablation_drop_t{t}", lambda spark, sf_dir, t=t: metrics.drop_from_all(_cv(t, _masked(t))(spark, sf_dir)))
add("pa_vs_pa1", _cv(0, [LearnerConfig("PA", "PA", 1.0, 30), LearnerConfig("PA1", "PA1", 0.001, 30), LearnerConfig("PA2", "PA2", 0.001, 30)]))
add("grid_c_epochs", lambda spark, sf_dir: learn.grid_search(Workspace(spark, sf_dir, "trade").training(0), (5, 30), (0.001, 0.01, 0.1)))


def _transfer(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Workspace(spark, sf_dir, "trade")
    model = learn.fit(w.training(0), SETTINGS[0])
    return metrics.confusion(learn.score(learn.samples(w.scaled().where("snap = 1").join(w.labelled(1).select("node", "y"), "node")), model, held_out=False), ["config"])


add("transfer_t0_t1", _transfer)


def _mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    config = LearnerConfig("mixed", "PA1", 0.001, 3)
    return learn.cross_validate_by(Workspace(spark, sf_dir, "trade").training(0), "mixed", lambda s: learn.fit_mixed(s, config, rounds=10))


def _offline(spark: SparkSession, sf_dir: str) -> DataFrame:
    return learn.cross_validate_by(Workspace(spark, sf_dir, "trade").training(0), "offline", learn.offline_max_margin)


#: A threshold that leaves more than 12.29 negatives to a positive, so that thinning has something to thin.
RARE = 8
add("cv_metrics_thinned", lambda spark, sf_dir: learn.cross_validate(learn.balance_negatives(Workspace(spark, sf_dir, "trade").training(0, RARE)), [SETTINGS[1]]))
on("trade", "thinned_sizes", lambda w: learn.balance_negatives(w.training(0, RARE)).groupBy("y").agg(F.count("*").alias("n")), f"""select y, count(*) n from (
  select node, case when growth >= {RARE} then 1 else -1 end y, count(*) filter (growth >= {RARE}) over () pos, count(*) filter (growth < {RARE}) over () neg from grown0)
  where y = 1 or ('0x' || substr(md5(node || ':9'), 1, 8))::bigint % 1000000 < pos * 12.29::double / greatest(neg, 1) * 1000000 group by y""")  # fmt: skip
add("mixed_learner_t0", _mixed)
add("offline_max_margin_t0", _offline)


def _watch(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Workspace(spark, sf_dir, "trade")
    model = learn.fit(w.training(0), SETTINGS[0])
    later = w.scaled().where("snap = 1").withColumn("y", F.lit(-1))
    return analysis.watchlist(learn.score(learn.samples(later), model, held_out=False))


add("watchlist_trade", _watch)


def _replay(algo: str, c: float) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = scan(spark, sf_dir, "embeddings").select(F.lpad(F.col("vec_id").cast("string"), 20, "0").alias("ord"), F.when(F.col("label") == 0, 1).otherwise(-1).alias("y"), F.col("embedding").cast("array<double>").alias("x"), F.lit(-1).alias("fold"))
        names = tuple(f"x{i}" for i in range(64))
        model = learn.fit_folds(rows, [LearnerConfig(algo, algo, c, 1)], 1, names)
        return model.select(F.posexplode("w").alias("i", "w"))

    return run


def _replay_sql(cap: str) -> str:
    loss = "(1 - y * list_dot_product(w, x))"
    step = f"case when {loss} > 0 then least({cap}, {loss} / list_dot_product(x, x)) * y else 0 end"
    return f"""with recursive s as materialized (select row_number() over (order by vec_id) - 1 i, embedding::double[] x, case when label = 0 then 1.0::double else -1.0::double end y from embeddings),
  run(i, w) as (select 0::bigint, list_transform(range(64), lambda k: 0.0::double) union all
  select run.i + 1, list_transform(range(64), lambda k: w[k + 1] + ({step}) * x[k + 1]) from run join s on s.i = run.i)
  select unnest(range(64))::int i, round(unnest(w), 6) + 0.0 w from run where i = (select count(*) from s)"""


add("pa_replay_embeddings", _replay("PA", 1.0), _replay_sql("1e308"))
add("pa1_replay_embeddings", _replay("PA1", 0.01), _replay_sql("0.01"))


def _doc_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = F.size(F.split("text", r"\s+"))
    length = F.greatest(F.length("text"), F.lit(1)).cast("double")
    share = lambda pattern: F.length(F.regexp_replace("text", pattern, "")) / length
    docs = scan(spark, sf_dir, "documents").join(scan(spark, sf_dir, "labels"), "doc_id")
    rows = docs.select(F.col("doc_id").cast("string").alias("node"), F.when(F.col("quality") == 0, 1).otherwise(-1).alias("y"), F.lit(1.0).alias("one"), (F.log1p(words.cast("double")) / 10).alias("words"), share("[^0-9]").alias("digits"), share("[^A-Z]").alias("capitals"), share("[^!%&*#$|]").alias("marks"), (F.size(F.array_distinct(F.split("text", r"\s+"))) / words).alias("distinct"))
    names = ("one", "words", "digits", "capitals", "marks", "distinct")
    return metrics.over_folds(learn.cross_validate(rows, [LearnerConfig("PA1", "PA1", 0.1, 20)], features=names), ["config"])


add("pa1_doc_quality", _doc_quality)


def _knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graphs.knn_edges(scan(spark, sf_dir, "embeddings"))


def _web_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Workspace(spark, sf_dir, "web").edges().where("snap = 2").select("src", "dst")


REACH = """, reach(a, b) as (select src, dst from e union select r.a, e.dst from reach r join e on e.src = r.b),
  comp as (select n.node, coalesce(min(r.b), n.node) comp from (select distinct unnest([src, dst]) node from e) n
  left join reach r on r.a = n.node and exists (select 1 from reach q where q.a = r.b and q.b = n.node) group by n.node)"""
KNN_SQL = """select src, dst from (select a.vec_id src, b.vec_id dst, row_number() over (partition by a.vec_id order by list_cosine_similarity(a.embedding::double[], b.embedding::double[]) desc, b.vec_id) r
  from embeddings a join embeddings b on a.vec_id <> b.vec_id) where r <= 2"""
add("scc_sizes_knn", lambda spark, sf_dir: scc.sizes(scc.components(cut(_knn(spark, sf_dir), "knn"))).groupBy("size").agg(F.count("*").alias("n")), "with recursive e as (" + KNN_SQL + ")" + REACH + " select size, count(*) n from (select count(*) size from comp group by comp) group by size")
add("scc_core_web", lambda spark, sf_dir: scc.core(scc.components(_web_links(spark, sf_dir))), "with recursive base as (" + duck.query("web", "select src, dst from edges where snap = 2", "edges") + "), e as (select * from base)" + REACH + " select node from comp where comp = (select comp from comp group by comp order by count(*) desc, comp limit 1)")
add("scc_peel_knn", lambda spark, sf_dir: scc.peel(_knn(spark, sf_dir), min_size=4).groupBy("round", "size").agg(F.countDistinct("comp").alias("n")))
add("knn_edges", _knn, KNN_SQL)
# the paper's 100 hosts to a large component are more than the stand-in has in all
add("spam_seeds_scc_web", lambda spark, sf_dir: Workspace(spark, sf_dir, "web").spam_by_structure(min_size=2))
add("spam_seeds_keyword_web", lambda spark, sf_dir: seeds.by_keyword(Workspace(spark, sf_dir, "web").nodes()).select("snap", "node"), duck.query("web", "select snap, node from bad", "bad"))
add("white_seeds_web", lambda spark, sf_dir: seeds.white_top_rank(Workspace(spark, sf_dir, "web").scores(), 20, seeds.by_suffix(Workspace(spark, sf_dir, "web").nodes().select("node").distinct(), [".org"])), duck.query("web", "select snap, node from (select snap, node, row_number() over (partition by snap order by round(pr, 15) desc, node) r from trust) where r <= 20 and node like '%.org'", "trust"))
#: Vectors of other sizes stop at other rounds; a fixed number of rounds compares them.
ALIKE = rank.RankConfig(iters=100, local_links=TO_FIXED_POINT.local_links, numbered_links=TO_FIXED_POINT.numbered_links)
add("seed_normalised_trust_trade", lambda spark, sf_dir: _seed_normalised(Workspace(spark, sf_dir, "trade")), duck.query("trade", f"select snap, node, {_r('rt', 'rt')} from trust", "trust", ALIKE.iters))
add("reach_from_seeds_trade", lambda spark, sf_dir: rank.reach(Workspace(spark, sf_dir, "trade").edges(), Workspace(spark, sf_dir, "trade").seeds().where("kind = 'white'"), TO_FIXED_POINT.iters).select("snap", "node"), duck.query("trade", "select snap, node from trust where white > 0", "trust"))


def _seed_normalised(w: Workspace) -> DataFrame:
    """Trust from the seed-normalised variant: the same as with core scores and the correction."""
    s = rank.seed_normalised(w.edges(), w.nodes(), w.seeds(), ALIKE).join(w.scores().select("snap", "node", "n_nodes", "n_white", "n_spam"), ["snap", "node"])
    return trust.relative_trust(s, normalised=True).select("snap", "node", "rt")


def _discounted(w: Workspace) -> DataFrame:
    bad = w.labelled(0, 1).where("y = 1").select("node")
    first = w.edges().where("snap = 0")
    pr = rank.discounted_pagerank(first, w.nodes().where("snap = 0"), bad, 0.5, w.config)
    n = w.nodes().where("snap = 0").agg(F.count("*").alias("n"))
    return pr.join(F.broadcast(n)).select("node", (F.col("pr") * F.col("n")).alias("pr"))


on("trade", "discounted_pagerank", _discounted)


def _convergence(w: Workspace) -> DataFrame:
    trace: list = []
    rank.all_scores(w.edges(), w.nodes(), w.seeds(), rank.RankConfig(iters=40, tol=1e-3, check_every=5), trace)
    return w.spark.createDataFrame([(k, v, r) for k, gone in trace for v, r in gone.items()], "round int, vector string, residual double")


on("trade", "convergence", _convergence)


def _dangling_sql(jump: str, part: str, rounds: int = 5) -> str:
    """Every node's score after some rounds in which dangling nodes give theirs away."""
    steps = [f"q0 as (select snap, node, {jump}::double v from jumps)"]
    for k in range(1, rounds + 1):
        steps.append(f"""l{k} as (select snap, sum(case when (snap, node) in (select snap, src from edges) then 0 else v end) lost, sum(j0) mass from q{k - 1} join (select snap, node, {jump}::double j0 from jumps) using (snap, node) group by snap),
q{k} as (select j.snap, j.node, {duck.ALPHA} * (coalesce(sum(q.v * share), 0) + any_value(lost * {part})) + {1 - duck.ALPHA} * any_value({jump}) v
  from jumps j join l{k} l on l.snap = j.snap join sizes z on z.snap = j.snap left join shares s on s.snap = j.snap and s.dst = j.node left join q{k - 1} q on q.snap = s.snap and q.node = s.src group by j.snap, j.node)""")
    return duck.query("handoff", f"select snap, node, {_r('v * n_nodes', 'score')} from q{rounds} join sizes using (snap)", "shares").replace("\nselect snap, node, round", ",\n" + ",\n".join(steps) + "\nselect snap, node, round")


def _sized(w: Workspace, scores: DataFrame, column: str) -> DataFrame:
    sizes = w.nodes().groupBy("snap").agg(F.count("*").alias("n_nodes"))
    return scores.join(F.broadcast(sizes), "snap").select("snap", "node", (F.col(column) * F.col("n_nodes")).alias("score"))


add("pagerank_dangling_uniform_handoff", lambda spark, sf_dir: _dangling(spark, sf_dir, "uniform"), _dangling_sql("jp", "1 / n_nodes"))
add("white_dangling_jump_handoff", lambda spark, sf_dir: _dangling(spark, sf_dir, "jump"), _dangling_sql("jw", "coalesce(jw / nullif(mass, 0), 0)"))


def _dangling(spark: SparkSession, sf_dir: str, policy: str) -> DataFrame:
    w, config = Workspace(spark, sf_dir, "handoff"), rank.RankConfig(iters=5, dangling=policy)
    if policy == "uniform":
        return _sized(w, rank.pagerank(w.edges(), w.nodes(), config), "pr")
    return _sized(w, rank.white(w.edges(), w.nodes(), w.seeds(), config), "white")


add("spam_alone_trade", lambda spark, sf_dir: _spam_alone(Workspace(spark, sf_dir, "trade")), duck.query("trade", f"select snap, node, {_r('spam * n_nodes', 'score')} from trust", "trust", ALIKE.iters))


def _spam_alone(w: Workspace) -> DataFrame:
    return _sized(w, rank.spam(w.edges(), w.nodes(), w.seeds(), ALIKE), "spam")
