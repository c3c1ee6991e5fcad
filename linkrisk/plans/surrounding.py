"""Queries around the methods: filters, joins, windows, sets, strings, dates, arrays and sketches on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkrisk.operators import graphs, neighbors, seeds
from linkrisk.plans import duck
from linkrisk.plans.workloads import _r, add, on
from linkrisk.plans.workspace import GRAPHS, Workspace
from linkrisk.sources.tables import SCHEMAS, scan

for name, schema in SCHEMAS.items():
    if name in ("region", "nation", "customer", "supplier", "part"):
        key = schema.split()[0]
        add(f"scan_{name}", lambda spark, sf_dir, name=name, key=key: scan(spark, sf_dir, name).agg(F.count("*").alias("n"), F.min(key).cast("long").alias("least"), F.max(key).cast("long").alias("most")), f"select count(*) n, min({key})::bigint least, max({key})::bigint most from {name}")

for g in GRAPHS:
    on(g, "filter_snapshot", lambda w: w.edges().where("snap = 1").select("src", "dst"), "select src, dst from edges where snap = 1", "edges")
    on(g, "nodes_min_degree", lambda w: graphs.degrees(w.edges()).where("out_deg + in_deg >= 3").select("snap", "node"), "select snap, node from (select snap, unnest([src, dst]) node from edges) group by all having count(*) >= 3", "edges")
    on(g, "top_pagerank", lambda w: w.scores().where("snap = 2").select("node", F.round(F.col("pr") * F.col("n_nodes"), 6).alias("pr")).orderBy(F.desc("pr"), "node").limit(10), "select node, round(pr * n_nodes, 6) + 0.0 pr from trust where snap = 2 order by 2 desc, node limit 10", "trust")
    on(g, "links_intersect", lambda w: w.edges().where("snap = 0").select("src", "dst").intersect(w.edges().where("snap = 1").select("src", "dst")), "select src, dst from edges where snap = 0 intersect select src, dst from edges where snap = 1", "edges")
    on(g, "links_except", lambda w: w.edges().where("snap = 1").select("src", "dst").exceptAll(w.edges().where("snap = 0").select("src", "dst")), "select src, dst from edges where snap = 1 except select src, dst from edges where snap = 0", "edges")
    on(g, "vanished_links", lambda w: w.edges().where("snap = 0").join(w.edges().where("snap = 1").select("src", "dst"), ["src", "dst"], "left_anti").select("src", "dst"), "select src, dst from edges where snap = 0 except select src, dst from edges where snap = 1", "edges")
    on(g, "seeds_union", lambda w: w.seeds().select("node").distinct(), "select node from good union select node from bad", "good")
    on(g, "unreached_nodes", lambda w: w.scores().where("white = 0 and spam = 0").select("snap", "node"), "select snap, node from trust where white = 0 and spam = 0", "trust")
    on(g, "edge_scores", lambda w: w.enriched().groupBy("snap").agg(F.count("*").alias("n"), F.sum("rt_dst").alias("total")), f"select snap, count(*) n, {_r('sum(rt_dst)', 'total')} from enriched group by snap", "enriched")
    on(g, "seed_flag", lambda w: w.nodes().join(w.seeds(), ["snap", "node"], "left").groupBy("snap", F.coalesce("kind", F.lit("none")).alias("kind")).agg(F.count("*").alias("n")), "select snap, case when node in (select node from bad b where b.snap = n.snap) then 'spam' when node in (select node from good g where g.snap = n.snap) then 'white' else 'none' end kind, count(*) n from nodes n group by all", "good")
    on(g, "growth_full_outer", lambda w: _full_outer(w), "select coalesce(a.node, b.node) node, a.n n_before, b.n n_after from (select * from spam_out where snap = 0) a full join (select * from spam_out where snap = 1) b on a.node = b.node", "spam_out")
    on(g, "mutual_links", lambda w: w.edges().alias("a").join(w.edges().alias("b"), F.expr("a.snap = b.snap and a.src = b.dst and a.dst = b.src and a.src < a.dst")).select("a.snap", "a.src", "a.dst"), "select a.snap, a.src, a.dst from edges a join edges b on a.snap = b.snap and a.src = b.dst and a.dst = b.src and a.src < a.dst", "edges")
    on(g, "two_hop", lambda w: _two_hop(w), "select o.snap, sum(o.n * i.n)::bigint paths from (select snap, dst node, count(*) n from edges group by all) i join (select snap, src node, count(*) n from edges group by all) o on o.snap = i.snap and o.node = i.node group by o.snap", "edges")
    on(g, "rt_percentiles", lambda w: w.trust().groupBy("snap").agg(*[F.percentile("rt", p / 100).alias(f"p{p}") for p in (10, 50, 90)]), "select snap, " + ", ".join(_r(f"quantile_cont(rt, {p / 100})", f"p{p}") for p in (10, 50, 90)) + " from trust group by snap", "trust")
    on(g, "corr_pr_spamout", lambda w: _correlation(w), f"select snap, {_r('covar_pop(pr * n_nodes, o_s_n) / nullif(stddev_pop(pr * n_nodes) * stddev_pop(o_s_n), 0)', 'corr')}, {_r('stddev(rt)', 'spread')} from feat group by snap", "feat")
    on(g, "growth_rollup", lambda w: w.labelled(0, 1).unionByName(w.labelled(1, 1)).rollup("t0", "y").agg(F.count("*").alias("n"), F.sum("growth").alias("growth")), "select t0, case when growth >= 1 then 1 else -1 end y, count(*) n, sum(growth)::bigint growth from (select * from grown0 union all select * from grown1) group by rollup (t0, y)")
    on(g, "links_cube", lambda w: w.enriched().cube("snap", (F.col("rt_src") < 0).alias("from_spam"), (F.col("rt_dst") < 0).alias("to_spam")).agg(F.count("*").alias("n")), "select snap, rt_src < 0 from_spam, rt_dst < 0 to_spam, count(*) n from enriched group by cube (1, 2, 3)", "enriched")
    on(g, "class_pivot", lambda w: w.trust().groupBy("snap").pivot("trust", ["normal", "spam", "neutral"]).count().fillna(0) if "trust" in w.trust().columns else _pivot(w), "select snap, count(*) filter (rt > 0) normal, count(*) filter (rt < 0) spam, count(*) filter (rt = 0) neutral from trust group by snap", "trust")
    on(g, "growth_lag", lambda w: _lag(w), "select snap, node, n, n - coalesce(lag(n) over (partition by node order by snap), 0) change from (select k.snap, k.node, coalesce(s.n, 0) n from nodes k left join spam_out s using (snap, node))", "spam_out")
    on(g, "top_per_class", lambda w: _top_per_class(w), "select kind, node, r::int r from (select case when rt < 0 then 'spam' when rt > 0 then 'normal' else 'neutral' end kind, node, row_number() over (partition by case when rt < 0 then 'spam' when rt > 0 then 'normal' else 'neutral' end order by round(pr * n_nodes, 9) desc, node) r from trust where snap = 1) where r <= 3", "trust")
    on(g, "rt_bin_range_join", lambda w: _range_join(w), "select b.bin, count(t.node) n from (select unnest(range(-10, 10)) bin) b left join trust t on t.rt >= b.bin and t.rt < b.bin + 1 group by b.bin", "trust")
    on(g, "distinct_targets", lambda w: w.edges().groupBy("snap").agg(F.countDistinct("dst").alias("n_dst"), F.countDistinct("src").alias("n_src")), "select snap, count(distinct dst) n_dst, count(distinct src) n_src from edges group by snap", "edges")
    on(g, "out_degree_histogram", lambda w: graphs.degrees(w.edges()).groupBy("snap", "out_deg").agg(F.count("*").alias("n")), "select snap, out_deg, count(*) n from (select s.snap, s.node, count(e.src) out_deg from seen s left join edges e on e.snap = s.snap and e.src = s.node group by all) group by all")
    on(g, "dangling_nodes", lambda w: graphs.degrees(w.edges()).where("out_deg = 0").select("snap", "node"), "select snap, node from seen except select snap, src from edges")
    on(g, "witness_semi_join", lambda w: w.trust().where("rt >= 0").join(w.enriched().where(neighbors.witness()).select("snap", F.col("src").alias("node")), ["snap", "node"], "left_semi").select("snap", "node"), "select snap, node from feat where rt >= 0 and has_witness", "feat")
    on(g, "adjacency_lists", lambda w: w.edges().where("snap = 0").groupBy("src").agg(F.array_join(F.sort_array(F.collect_set("dst")), ",").alias("targets")), "select src, string_agg(dst, ',' order by dst) targets from edges where snap = 0 group by src", "edges")
    on(g, "neighbour_overlap", lambda w: _overlap(w), "select a.src, a.dst, count(*) shared from (select src, dst from edges where snap = 0) a join (select src, dst from edges where snap = 0) b on b.src = a.src join (select src, dst from edges where snap = 0) c on c.src = a.dst and c.dst = b.dst group by all", "edges")


def _correlation(w: Workspace) -> DataFrame:
    """(snap, corr, spread); null where a side is constant."""
    x, y = F.col("pr") * F.col("n_nodes"), F.col("o_s_n").cast("double")
    return w.features().groupBy("snap").agg(F.try_divide(F.covar_pop(x, y), F.stddev_pop(x) * F.stddev_pop(y)).alias("corr"), F.stddev("rt").alias("spread"))


def _full_outer(w: Workspace) -> DataFrame:
    a, b = (w.spam_counts().where(F.col("snap") == t).select("node", F.col("n").alias(c)) for t, c in ((0, "n_before"), (1, "n_after")))
    return a.join(b, "node", "full_outer").select("node", "n_before", "n_after")


def _two_hop(w: Workspace) -> DataFrame:
    """Paths of two links through a node are its in-degree times its out-degree: no path is listed."""
    return graphs.degrees(w.edges()).groupBy("snap").agg(F.sum(F.col("in_deg") * F.col("out_deg")).alias("paths")).where("paths > 0")


def _pivot(w: Workspace) -> DataFrame:
    from linkrisk.operators.trust import classify

    return classify(w.trust()).groupBy("snap").pivot("trust", ["normal", "spam", "neutral"]).count().fillna(0)


def _lag(w: Workspace) -> DataFrame:
    rows = w.nodes().join(w.spam_counts(), ["snap", "node"], "left").select("snap", "node", F.coalesce("n", F.lit(0)).cast("long").alias("n"))
    return rows.withColumn("change", F.col("n") - F.coalesce(F.lag("n").over(Window.partitionBy("node").orderBy("snap")), F.lit(0)))


def _top_per_class(w: Workspace) -> DataFrame:
    from linkrisk.operators.trust import trust_class

    best = Window.partitionBy("kind").orderBy(F.desc("p"), "node")
    rows = w.trust().where("snap = 1").select(trust_class(F.col("rt")).alias("kind"), "node", F.round(F.col("pr") * F.col("n_nodes"), 9).alias("p"))
    return rows.withColumn("r", F.row_number().over(best)).where("r <= 3").select("kind", "node", "r")


def _range_join(w: Workspace) -> DataFrame:
    """Bins by a range; the bin number makes it an equality."""
    bins = w.spark.range(-10, 10).withColumnRenamed("id", "bin")
    inside = w.trust().select("node", F.floor("rt").alias("bin"))
    return bins.join(inside, "bin", "left").groupBy("bin").agg(F.count("node").alias("n"))


def _overlap(w: Workspace) -> DataFrame:
    """Targets that the two ends of a link share: a two-step equality join that follows the links there are."""
    e = w.edges().where("snap = 0").select("src", "dst")
    near = e.join(e.select("src", F.col("dst").alias("shared")), "src")
    return near.join(e.select(F.col("src").alias("dst"), F.col("dst").alias("shared")), ["dst", "shared"]).groupBy("src", "dst").agg(F.count("*").alias("shared"))


def _pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(spark, sf_dir, "pages").withColumn("host", graphs.host_of())


HOST = "lower(regexp_extract(url, '^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)', 1))"
add("hosts_keyword", lambda s, d: seeds.by_keyword(_pages(s, d).select(F.col("host").alias("node")).distinct()), f"select distinct {HOST} node from pages where regexp_matches({HOST}, '{'|'.join(seeds.SPAM_TERMS)}')")
add("hosts_suffix", lambda s, d: seeds.by_suffix(_pages(s, d).select(F.col("host").alias("node")).distinct(), [".org"]), f"select distinct {HOST} node from pages where {HOST} like '%.org'")
add("host_parts", lambda s, d: _pages(s, d).groupBy(F.substring_index("host", ".", -2).alias("domain"), F.substring_index("host", ".", -1).alias("tld"), F.size(F.split("host", r"\.")).alias("labels")).agg(F.count("*").alias("n")), f"select array_to_string(string_split(h, '.')[-2:], '.') as \"domain\", string_split(h, '.')[-1] tld, len(string_split(h, '.'))::int labels, count(*) n from (select {HOST} h from pages) group by all")
add("path_depth", lambda s, d: _pages(s, d).select(F.size(F.filter(F.split(F.regexp_replace(F.regexp_replace("url", r"[?#].*$", ""), r"^[a-z]+://[^/]*", ""), "/"), lambda x: x != "")).alias("depth")).groupBy("depth").agg(F.count("*").alias("n")), "select len(list_filter(string_split(regexp_replace(regexp_replace(url, '[?#].*$', ''), '^[a-z]+://[^/]*', ''), '/'), lambda x: x <> ''))::int as \"depth\", count(*) n from pages group by all")
add("host_digit_ratio", lambda s, d: _pages(s, d).select("host").distinct().select("host", (F.length(F.regexp_replace("host", "[^0-9]", "")) / F.length("host")).alias("digits")), f"select h host, {_r('length(regexp_replace(h, $$[^0-9]$$, $$$$, $$g$$)) / length(h)', 'digits')} from (select distinct {HOST} h from pages)")
add("similar_hosts", lambda s, d: _similar_hosts(s, d), f"select a.h host, b.h other, levenshtein(a.h, b.h)::int distance from (select distinct {HOST} h from pages) a join (select distinct {HOST} h from pages) b on a.h < b.h and array_to_string(string_split(a.h, '.')[-2:], '.') = array_to_string(string_split(b.h, '.')[-2:], '.') where levenshtein(a.h, b.h) <= 2")
add("page_links", lambda s, d: graphs.page_links(scan(s, d, "pages")).groupBy("page_id").agg(F.count("*").alias("n"), F.countDistinct("path").alias("n_paths")), "select page_id, count(*) n, count(distinct path) n_paths from (select page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) path from pages) group by page_id")


def _similar_hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts of one registered domain within two edits of each other."""
    h = _pages(spark, sf_dir).select("host").distinct().withColumn("site", F.substring_index("host", ".", -2))
    both = h.join(h.withColumnRenamed("host", "other"), "site").where("host < other")
    return both.withColumn("distance", F.levenshtein("host", "other")).where("distance <= 2").select("host", "other", "distance")


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(spark, sf_dir, "events")


EVENT_SQL = "(select *, cast(json_extract(props, '$.k') as bigint) k from events)"
add("tumbling_links", lambda s, d: _events(s, d).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n"), "select strftime(ts, '%Y-%m-%d') as \"day\", event_type, count(*) n from events group by all")
add("sliding_links", lambda s, d: _events(s, d).groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "n"), "select strftime(d, '%Y-%m-%d') as \"day\", count(*) n from (select unnest([date_trunc('day', ts), date_trunc('day', ts) - interval 1 day]) d from events) group by all")
add("session_users", lambda s, d: _events(s, d).groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n")).groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest")), "select user_id, count(*) sessions, max(n) longest from (select user_id, s, count(*) n from (select user_id, sum(fresh) over (partition by user_id order by ts, event_id) s from (select user_id, ts, event_id, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 6 hours then 0 else 1 end fresh from events)) group by all) group by user_id")
add("interval_pairs", lambda s, d: _interval_pairs(s, d), "select a.user_id, count(*) n from events a join events b on a.user_id = b.user_id and a.event_id <> b.event_id and b.ts > a.ts and b.ts <= a.ts + interval 1 hour group by a.user_id")
add("moving_week", lambda s, d: _moving_week(s, d), "select strftime(d, '%Y-%m-%d') as \"day\", sum(n) over (order by d rows between 6 preceding and current row)::bigint as \"week\" from (select date_trunc('day', ts) d, count(*) n from events group by 1)")
add("props_json", lambda s, d: _events(s, d).select(F.from_json("props", "k long").alias("p")).groupBy(F.col("p.k").alias("k")).agg(F.count("*").alias("n")), f"select k, count(*) n from {EVENT_SQL} group by k")
add("asof_score_event", lambda s, d: _asof(s, d), duck.query("handoff", f"select snap, count(*) n, {_r('sum(rt)', 'total')} from (select e.user_id, s.snap, s.rt from (select user_id, 'U' || user_id node, ts from events) e asof join (select node, snap, rt, timestamp '2024-01-01' + snap * interval 10 days since from trust) s on e.node = s.node and e.ts >= s.since) group by snap", "trust"))
add("quarter_links", lambda s, d: scan(s, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q")).agg(F.count("*").alias("n")), "select year(o_orderdate)::int y, quarter(o_orderdate)::int q, count(*) n from orders group by all")


def _interval_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of events of a user within an hour, met through hour buckets of the same or the next hour."""
    e = _events(spark, sf_dir).select("event_id", "user_id", "ts", F.date_trunc("hour", F.col("ts").cast("timestamp")).cast("long").alias("h"))
    later = e.select("user_id", F.col("event_id").alias("id2"), F.col("ts").alias("ts2"), F.explode(F.array(F.col("h"), F.col("h") - 3600)).alias("h"))
    hit = e.join(later, ["user_id", "h"]).where("event_id <> id2 and ts2 > ts and ts2 <= ts + interval 1 hour")
    return hit.groupBy("user_id").agg(F.count("*").alias("n"))


def _moving_week(spark: SparkSession, sf_dir: str) -> DataFrame:
    days = _events(spark, sf_dir).groupBy(F.date_trunc("day", "ts").alias("d")).agg(F.count("*").alias("n"))
    return days.select(F.date_format("d", "yyyy-MM-dd").alias("day"), F.sum("n").over(Window.orderBy("d").rowsBetween(-6, 0)).alias("week"))  # one row a day


def _asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event with the last score of its user at or before it: scores and events in one order, scores carried forward."""
    w = Workspace(spark, sf_dir, "handoff")
    s = w.trust().select("node", F.expr("timestamp_ntz'2024-01-01 00:00:00' + make_interval(0, 0, 0, snap * 10, 0, 0, 0)").alias("ts"), F.lit(0).alias("kind"), "snap", "rt")
    e = _events(spark, sf_dir).select(F.concat(F.lit("U"), F.col("user_id").cast("string")).alias("node"), F.col("ts").cast("timestamp_ntz").alias("ts"), F.lit(1).alias("kind"), F.lit(None).cast("int").alias("snap"), F.lit(None).cast("double").alias("rt"))
    carried = Window.partitionBy("node").orderBy("ts", "kind").rowsBetween(Window.unboundedPreceding, 0)
    both = s.unionByName(e).select("kind", F.last("snap", True).over(carried).alias("snap"), F.last("rt", True).over(carried).alias("rt"))
    return both.where("kind = 1 and snap is not null").groupBy("snap").agg(F.count("*").alias("n"), F.sum("rt").alias("total"))


add("revenue_by_nation", lambda s, d: scan(s, d, "lineitem").join(scan(s, d, "orders"), F.expr("l_orderkey = o_orderkey")).join(scan(s, d, "customer"), F.expr("o_custkey = c_custkey")).join(F.broadcast(scan(s, d, "nation")), F.expr("c_nationkey = n_nationkey")).groupBy("n_name", F.year("o_orderdate").alias("y")).agg(F.round(F.sum(F.expr("l_extendedprice * (1 - l_discount)")), 0).alias("revenue")), "select n_name, year(o_orderdate)::int y, round(sum(l_extendedprice * (1 - l_discount)), 0) revenue from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey group by all")
add("top_returned_suppliers", lambda s, d: scan(s, d, "lineitem").where("l_returnflag = 'R'").groupBy("l_suppkey").agg(F.round(F.sum("l_extendedprice"), 2).alias("v")).orderBy(F.desc("v"), "l_suppkey").limit(10), "select l_suppkey, round(sum(l_extendedprice), 2) v from lineitem where l_returnflag = 'R' group by 1 order by v desc, l_suppkey limit 10")
add("customers_without_orders", lambda s, d: scan(s, d, "customer").join(scan(s, d, "orders"), F.expr("c_custkey = o_custkey"), "left_anti").select("c_custkey"), "select c_custkey from customer where c_custkey not in (select o_custkey from orders)")
add("returned_share", lambda s, d: scan(s, d, "lineitem").groupBy("l_linestatus").agg((F.count_if(F.col("l_returnflag") == "R") / F.count("*")).alias("share")), f"select l_linestatus, {_r('count(*) filter (l_returnflag = $$R$$) / count(*)', 'share')} from lineitem group by 1")
add("orders_by_priority", lambda s, d: scan(s, d, "orders").groupBy("o_orderpriority").agg(F.count("*").alias("n")).where("n > 10"), "select o_orderpriority, count(*) n from orders group by 1 having count(*) > 10")
add("embedding_norms", lambda s, d: scan(s, d, "embeddings").groupBy("label").agg(F.avg(F.sqrt(F.aggregate(F.transform(F.col("embedding").cast("array<double>"), lambda x: x * x), F.lit(0.0), lambda a, x: a + x))).alias("norm")), f"select label, {_r('avg(sqrt(list_dot_product(embedding::double[], embedding::double[])))', 'norm')} from embeddings group by 1")
add("document_shape", lambda s, d: scan(s, d, "documents").groupBy("source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"), F.countDistinct("lang").alias("langs")), "select source, count(*) n, sum(n_chars)::bigint chars, count(distinct lang) langs from documents group by 1")
add("conversation_turns", lambda s, d: scan(s, d, "conversations").groupBy("conv_id").agg(F.count("*").alias("turns"), F.max_by("role", "turn").alias("last_role"), F.sum(F.length("text")).alias("chars")), "select conv_id, count(*) turns, arg_max(role, turn) last_role, sum(length(text))::bigint chars from conversations group by 1")
add("benchmark_words", lambda s, d: scan(s, d, "benchmark").select("item_id", F.size(F.split(F.trim("text"), " +")).alias("words")), "select item_id, len(regexp_split_to_array(trim(text), ' +'))::int words from benchmark")


def _streamed(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkrisk.streaming.monitor import growth_from_stream

    w = Workspace(spark, sf_dir, "handoff")
    return growth_from_stream(spark, f"{sf_dir}/events.parquet", w.trust(), w.nodes().select("node").distinct())


add("stream_growth_handoff", _streamed, duck.query("handoff", "select t0, node, n_before, n_after, growth from grown0", "grown0"))


def _sql_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkrisk.functions.registry import register

    register(spark)
    Workspace(spark, sf_dir, "trade").scores().createOrReplaceTempView("linkrisk_scores")
    return spark.sql("select snap, trust_class(relative_trust(white, spam, ln(n_white) - ln(n_spam))) trust, count(*) n from linkrisk_scores where white > 0 and spam > 0 group by 1, 2")


add("sql_functions_trade", _sql_functions, duck.query("trade", "select snap, case when rt > 0 then 'normal' when rt < 0 then 'spam' else 'neutral' end trust, count(*) n from (select snap, ln(white) - ln(spam) - (ln(n_white) - ln(n_spam)) rt from trust where white > 0 and spam > 0) group by all", "trust"))


def _link_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkrisk.functions.registry import register

    register(spark)
    scan(spark, sf_dir, "pages").createOrReplaceTempView("linkrisk_pages")
    return spark.sql("select page_id, position, target from linkrisk_pages, lateral link_extract(html)")


add("link_extract_pages", _link_table, "select page_id, unnest(range(len(t)))::int as \"position\", unnest(t) target from (select page_id, regexp_extract_all(html, 'href=\"([^\"]*)\"', 1) t from pages)")


def _auc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkrisk.functions.registry import auc

    w = Workspace(spark, sf_dir, "trade")
    # n_before is o_s_n of the first snapshot, so no link needs the trust of both ends
    rows = w.labelled(0).select(F.col("n_before").cast("double").alias("score"), F.col("y").cast("double").alias("y"), F.lit(0).alias("snap"))
    return rows.groupBy("snap").agg(auc("score", "y").alias("auc"))


add("auc_spam_out_trade", _auc, duck.query("trade", f"select 0::int snap, {_r('avg(case when a.o_s_n > b.o_s_n then 1.0::double when a.o_s_n = b.o_s_n then 0.5 else 0 end)', 'auc')} from (select o_s_n from feat join grown0 using (node) where snap = 0 and growth >= 4) a, (select o_s_n from feat join grown0 using (node) where snap = 0 and growth < 4) b", "grown0"))


def _weak(w: Workspace) -> DataFrame:
    from linkrisk.operators.components import connected_components

    return connected_components(w.edges().where("snap = 0").select(F.col("src").alias("a"), F.col("dst").alias("b"))).groupBy("component").agg(F.count("*").alias("size"))


add("weak_components_web", lambda spark, sf_dir: _weak(Workspace(spark, sf_dir, "web")), "with recursive base as (" + duck.query("web", "select src, dst from edges where snap = 0", "edges") + "), e as (select src a, dst b from base union select dst, src from base), reach(node, b) as (select a, a from e union select r.node, e.b from reach r join e on e.a = r.b) select component, count(*) size from (select node, min(b) component from reach group by node) group by component")


def _single_feature(w: Workspace) -> DataFrame:
    """The best F of each single feature: nodes at or over a threshold are called emitters. Thresholds are the feature's own
    values; running sums from above give all of them in one pass a feature."""
    rows = w.features().where("snap = 0").join(w.labelled(0, 1).select("node", "y"), "node")
    long = rows.select((F.col("y") == 1).cast("long").alias("hit"), F.explode(F.map_from_arrays(F.array(*[F.lit(c) for c in ("pr", "spam", "o_s_n")]), F.array(*[F.round(F.col(c).cast("double") * (F.col("n_nodes") if c != "o_s_n" else 1), 9) for c in ("pr", "spam", "o_s_n")]))).alias("feature", "value"))
    steps = long.groupBy("feature", "value").agg(F.sum("hit").alias("tp"), F.count("*").alias("n"))
    down, whole = Window.partitionBy("feature").orderBy(F.desc("value")), Window.partitionBy("feature")
    run = steps.select("feature", "value", F.sum("tp").over(down).alias("tp"), F.sum("n").over(down).alias("called"), F.sum("tp").over(whole).alias("all_hits"))
    return run.groupBy("feature").agg(F.max(2 * F.col("tp") / (F.col("called") + F.col("all_hits"))).alias("best_f1"))


for g in ("trade", "handoff"):
    on(g, "single_feature_scan", _single_feature, f"""select feature, {_r('max(2 * tp / (called + hits))', 'best_f1')} from (
  select feature, sum(tp) over (partition by feature order by v desc) tp, sum(n) over (partition by feature order by v desc) called, sum(tp) over (partition by feature) hits from (
    select feature, v, sum(hit) tp, count(*) n from (select case when growth >= 1 then 1 else 0 end hit, unnest(['pr', 'spam', 'o_s_n']) feature, unnest([round(pr * n_nodes, 9), round(spam * n_nodes, 9), round(o_s_n::double, 9)]) v
      from feat join grown0 using (node) where snap = 0) group by all)) group by feature""")  # fmt: skip
MD5_SHARE = "cast(conv(substring(md5(concat(node, ':draw')), 1, 8), 16, 10) as bigint) % 2 = 0"
for g in GRAPHS:
    on(g, "random_simulation", lambda w: _drawn(w), "select count(*) drawn, count(*) filter (growth >= 1) hits from grown0 where ('0x' || substr(md5(node || ':draw'), 1, 8))::bigint % 2 = 0")
    on(g, "approx_distinct_targets", lambda w: w.edges().groupBy("snap").agg(F.approx_count_distinct("dst", 0.02).alias("n_dst")))
    on(g, "fold_sizes", lambda w: _folds(w), "select fold, count(*) n from (select ntile(5) over (order by md5(node || ':7'), node) - 1 fold from grown0) group by fold")


def _drawn(w: Workspace) -> DataFrame:
    return w.growth(0).where(MD5_SHARE).agg(F.count("*").alias("drawn"), F.count_if(F.col("growth") >= 1).alias("hits"))


def _folds(w: Workspace) -> DataFrame:
    from linkrisk.operators.learn import exact_folds

    return exact_folds(w.growth(0)).groupBy(F.col("fold").cast("long").alias("fold")).agg(F.count("*").alias("n"))


def _ablation_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    from linkrisk.operators.features import mask_name
    from linkrisk.operators.learn import LearnerConfig, cross_validate

    configs = [LearnerConfig(mask_name(d), "PA1", 0.001, 30, d) for d in ((), ("PR",), ("oS",))]
    by_fold = cross_validate(Workspace(spark, sf_dir, "trade").training(0), configs)
    return by_fold.groupBy("fold").pivot("config", [c.name for c in configs]).agg(F.first("f1"))


add("ablation_pivot", _ablation_pivot)
