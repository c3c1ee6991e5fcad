"""Learners, the peel, dangling policies and variants against plain readings of their rules."""

import hashlib
import math
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from linkrisk.operators import features as feat
from linkrisk.operators import graphs, labels, learn, metrics, rank, scc, seeds, trust
from linkrisk.plans import surrounding, workloads, workspace  # noqa: F401  surrounding adds its queries


def reachable(links):
    """(node, least node of its strong component) by closing the reach of every node."""
    nodes = sorted({x for p in links for x in p})
    place = {x: i for i, x in enumerate(nodes)}
    reach = np.eye(len(nodes), dtype=bool)
    for a, b in links:
        reach[place[a], place[b]] = True
    for k in range(len(nodes)):
        reach |= reach[:, k : k + 1] & reach[k]
    return {x: nodes[int(np.flatnonzero(reach[i] & reach[:, i])[0])] for i, x in enumerate(nodes)}


def peeled(links, rounds, min_size, prune):
    """The peel by a plain reading: decompose, report large components beside the core, prune the core, again."""
    links, out = {p for p in links if p[0] != p[1]}, set()
    for i in range(rounds + 1):
        comp = reachable(links)
        size = {c: list(comp.values()).count(c) for c in set(comp.values())}
        core = min(size, key=lambda c: (-size[c], c))
        out |= {(i, x, c, size[c]) for x, c in comp.items() if size[c] > min_size and c != core}
        links = {(a, b) for a, b in links if comp[a] == comp[b] == core}
        while True:
            ends = [x for p in links for x in p]
            small = {x for x in ends if ends.count(x) < 2 + i}
            left = {(a, b) for a, b in links if a not in small and b not in small}
            stop = prune == "once" or left == links
            links = left
            if stop:
                break
        if not links:
            break
    return out


@pytest.mark.parametrize("prune, local_edges", [("once", 10**6), ("fixpoint", 10**6), ("once", 10), ("fixpoint", 10)])
def test_peel_against_brute_force(spark, prune, local_edges):
    rng = np.random.default_rng(11)
    links = {(int(a), int(b)) for a, b in rng.integers(0, 26, (75, 2))}
    links |= {(a, b) for a in range(30, 35) for b in range(30, 35)} | {(0, 30), (31, 40), (40, 1)} | {(50, 51), (51, 52), (52, 50), (1, 50)}
    df = spark.createDataFrame(sorted(links), "src long, dst long")
    got = {tuple(r) for r in scc.peel(df, rounds=4, min_size=2, prune=prune, local_edges=local_edges).select("round", "node", "comp", "size").collect()}
    assert got == peeled(links, 4, 2, prune) and len({r[0] for r in got}) > 1


def test_structure_joins_the_spam_seeds(spark, small):
    from linkrisk.plans.workspace import Workspace

    w = Workspace(spark, small.replace("sf0.001", "sf0.01"), "web")
    want = {(r["snap"], r["node"]) for r in w.nodes().collect() if any(t in r["node"] for t in seeds.SPAM_TERMS)}
    links = [tuple(r) for r in w.edges().select("snap", "src", "dst").collect()]
    for t in range(3):
        want |= {(t, r[1]) for r in peeled({(a, b) for s, a, b in links if s == t}, 9, 2, "once")}
    assert {tuple(r) for r in w.spam_by_structure(min_size=2).collect()} == want
    assert {(r["snap"], r["node"]) for r in w.seeds().where("kind = 'spam'").collect()} == {(r["snap"], r["node"]) for r in w.spam_by_structure().collect()}


def replayed(x, y, c, seed=7):
    """Weights by the update rules, one sample at a time."""
    w = [0.0] * x.shape[1]
    for epoch in range(c.epochs):
        order = range(len(y)) if epoch == 0 else np.random.Generator(np.random.PCG64([c.seed, epoch])).permutation(len(y))
        for i in order:
            margin, square = sum(a * b for a, b in zip(x[i], w)), sum(a * a for a in x[i])
            if square and 1 - y[i] * margin > 0:
                loss = 1 - y[i] * margin
                tau = {"PA": loss / square, "PA1": min(c.c, loss / square), "PA2": loss / (square + 1 / (2 * c.c))}[c.algo]
                w = [a + tau * y[i] * b for a, b in zip(w, x[i])]
    return np.array(w)


def measured(y, called):
    tp, fp, fn = int(((y > 0) & called).sum()), int(((y < 0) & called).sum()), int(((y > 0) & ~called).sum())
    p, r = tp / (tp + fp) if tp + fp else 0.0, tp / (tp + fn) if tp + fn else 0.0
    return tp, fp, fn, p, r, 2 * p * r / (p + r) if p + r else 0.0


def cross_validated(rows, configs):
    """rows (node, y, features) -> {(config, fold): measures}, with folds of equal size in the order of a digest."""
    def digest(node, seed):
        return hashlib.md5(f"{node}:{seed}".encode()).hexdigest()

    ranked = sorted(rows, key=lambda r: (digest(r[0], 8), r[0]))
    n, k = len(ranked), 5
    sizes = [n // k + (f < n % k) for f in range(k)]
    fold = {r[0]: f for f in range(k) for r in ranked[sum(sizes[:f]) : sum(sizes[: f + 1])]}
    rows = sorted(rows, key=lambda r: digest(r[0], 7))
    x, y, f = np.array([r[2] for r in rows]), np.array([r[1] for r in rows]), np.array([fold[r[0]] for r in rows])
    out = {}
    for c in configs:
        kept = [i for i, name in enumerate(feat.FEATURES) if name in feat.kept_features(c.drop)]
        for t in range(k):
            w = replayed(x[f != t][:, kept], y[f != t], c)
            out[c.name, t] = measured(y[f == t], x[f == t][:, kept] @ w > 0)
    return out


def rows_of(df):
    return [(r["node"], r["y"], [float(r[c]) for c in feat.FEATURES]) for r in df.collect()]


def test_published_table_by_replay(spark, small):
    """Cross-validation, every ablation, the three learners, the grid and thinned negatives, value by value."""
    from linkrisk.plans import workloads
    from linkrisk.plans.workspace import Workspace

    w = Workspace(spark, small, "trade")
    for t in (0, 1):
        configs = workloads._masked(t)
        if t:
            configs = [replace(c, epochs=6) for c in configs[:3]]
        df = w.training(t)
        want = cross_validated(rows_of(df), configs)
        got = {(r["config"], r["fold"]): tuple(r[c] for c in ("tp", "fp", "fn", "precision", "recall", "f1")) for r in learn.cross_validate(df, configs).collect()}
        assert set(got) == set(want) and all(got[k] == pytest.approx(want[k]) for k in want)
    first = w.training(0)
    learners = [learn.LearnerConfig(a, a, c, 4) for a, c in (("PA", 1.0), ("PA1", 0.001), ("PA2", 0.001))]
    grid = [learn.LearnerConfig(f"epochs={e},C={c:g}", "PA1", c, e) for e in (2, 5) for c in (0.001, 0.1)]
    want = cross_validated(rows_of(first), learners + grid)
    by = {r["config"]: r for r in metrics.over_folds(learn.cross_validate(first, learners), ["config"]).collect()}
    by |= {r["config"]: r for r in learn.grid_search(first, (2, 5), (0.001, 0.1)).collect()}
    for c in learners + grid:
        folds = np.array([want[c.name, f] for f in range(5)])
        assert (by[c.name]["precision"], by[c.name]["recall"], by[c.name]["f1"]) == pytest.approx(tuple(folds[:, 3:].mean(axis=0)))
        tp, fp, fn = folds[:, :3].sum(axis=0)
        assert by[c.name]["pooled_f1"] == pytest.approx(2 * tp / max(1, 2 * tp + fp + fn))
    drops = {r["config"]: r["drop_f1"] for r in metrics.drop_from_all(metrics.over_folds(learn.cross_validate(first, learners[:1] + [replace(learners[1], name="All")]), ["config"])).collect()}
    assert drops["All"] == 0 and drops["PA"] == pytest.approx(by["PA1"]["f1"] - by["PA"]["f1"])
    rare = max(e for e in range(1, 40) if w.labelled(0, e).where("y = 1").count())
    many, thin = rows_of(w.training(0, rare)), rows_of(learn.balance_negatives(w.training(0, rare)))
    pos, neg = sum(r[1] == 1 for r in many), sum(r[1] != 1 for r in many)
    assert neg > 12.29 * pos
    kept = [r for r in many if r[1] == 1 or int(hashlib.md5(f"{r[0]}:9".encode()).hexdigest()[:8], 16) % 10**6 < 12.29 * pos / neg * 10**6]
    assert sorted(kept) == sorted(thin) and len(thin) < len(many)


def test_transfer_by_replay(spark, small):
    from linkrisk.plans import workloads
    from linkrisk.plans.workspace import Workspace

    w = Workspace(spark, small, "trade")
    rows = sorted(rows_of(w.training(0)), key=lambda r: hashlib.md5(f"{r[0]}:7".encode()).hexdigest())
    weights = replayed(np.array([r[2] for r in rows]), np.array([r[1] for r in rows]), workloads.SETTINGS[0])
    later = rows_of(w.scaled().where("snap = 1").join(w.labelled(1).select("node", "y"), "node"))
    want = measured(np.array([r[1] for r in later]), np.array([r[2] for r in later]) @ weights > 0)
    got = workloads.QUERIES["transfer_t0_t1"](spark, small).first()
    assert (got["tp"], got["fp"], got["fn"]) == want[:3] and got["f1"] == pytest.approx(want[5], abs=1e-5)


def test_a_fit_too_large_for_a_task_says_so(spark):
    df = spark.createDataFrame([(f"n{i}", 1, *[0.5] * 17) for i in range(8)], "node string, y int, " + ", ".join(f"{c} double" for c in feat.FEATURES))
    with pytest.raises(Exception, match="fit_mixed"):
        learn.fit_folds(learn.samples(df), [learn.LearnerConfig()], 5, most_rows=3).collect()


def test_lost_mass_does_not_make_plans_grow(spark):
    e = spark.createDataFrame([(0, "a", "b"), (0, "b", "c"), (0, "a", "c"), (0, "c", "d")], "snap int, src string, dst string")
    nodes = graphs.snapshot_nodes(e)
    base = nodes.withColumn("jump_pr", F.lit(0.25))
    got = {}
    for policy in ("uniform", "jump"):
        config = rank.RankConfig(iters=12, dangling=policy)
        df = rank.pagerank(e, nodes, config)
        assert df._jdf.queryExecution().optimizedPlan().toString().count("Join") <= 2
        got[policy] = {r["node"]: r["pr"] for r in df.collect()}
    links = {"a": ["b", "c"], "b": ["c"], "c": ["d"], "d": []}
    v = dict.fromkeys("abcd", 0.25)
    for _ in range(12):
        v = {n: 0.15 / 4 + 0.85 * (v["d"] / 4 + sum(v[s] / len(links[s]) for s in links if n in links[s])) for n in links}
    assert got["uniform"] == pytest.approx(v) and got["jump"] == pytest.approx(v) and sum(v.values()) == pytest.approx(1) and base.count() == 4


def test_stopping_by_the_largest_change(spark):
    e = spark.createDataFrame([(0, "a", "b"), (0, "b", "a"), (0, "a", "c"), (0, "c", "a")], "snap int, src string, dst string")
    rounds = {}
    for norm in ("max", "l1"):
        trace = []
        nodes = graphs.snapshot_nodes(e).withColumn("j", F.lit(1 / 3))
        rank.propagate(e, nodes, {"pr": "j"}, rank.RankConfig(iters=60, tol=1e-4, norm=norm, check_every=1), trace=trace).collect()
        rounds[norm] = len(trace)
        assert trace[-1][1]["pr"] < 1e-4 <= trace[-2][1]["pr"]
    assert rounds["max"] < rounds["l1"]


def test_trust_and_growth_variants(spark):
    rows = [(0, "a", 0.2, 0.0, 4, 1, 2), (0, "b", 0.1, 0.4, 4, 1, 2), (1, "a", 0.1, 0.1, 4, 1, 2), (1, "b", 0.3, 0.1, 4, 1, 2)]
    s = spark.createDataFrame(rows, "snap int, node string, white double, spam double, n_nodes long, n_white long, n_spam long")

    def rt(**more):
        return {(r["snap"], r["node"]): r["rt"] for r in trust.relative_trust(s, **more).collect()}

    d = math.log(1) - math.log(2)
    assert rt(zero="const_floor") == pytest.approx({(0, "a"): math.log(0.2 / 1e-12) - d, (0, "b"): math.log(0.25) - d, (1, "a"): -d, (1, "b"): math.log(3) - d})
    assert set(rt(zero="drop")) == {(0, "b"), (1, "a"), (1, "b")}
    assert rt(base=10)[0, "b"] == pytest.approx((math.log(0.25) - d) / math.log(10))
    e = spark.createDataFrame([(0, "x", "b"), (1, "x", "b")], "snap int, src string, dst string")
    t = trust.relative_trust(s)
    assert {k: {(r["snap"], r["n"]) for r in labels.spam_out(e, t, k).collect()} for k in ("own", "base", "latest")} == {"own": {(0, 1)}, "base": {(0, 1), (1, 1)}, "latest": set()}


def test_rounds_in_one_task_stop_alike(spark):
    """Both plans of the loop give the same scores: two vectors, links that leave the nodes, a fixed number of rounds or a residual."""
    rng = np.random.default_rng(5)
    links = sorted({(int(s), f"n{a}", f"n{b}") for s, a, b in zip(rng.integers(0, 2, 90), rng.integers(0, 20, 90), rng.integers(0, 22, 90)) if a != b})
    e = spark.createDataFrame(links, "snap int, src string, dst string")
    nodes = spark.createDataFrame([(s, f"n{i}", 0.05, 0.05 * (i % 3 == 0)) for s in (0, 1) for i in range(20)], "snap int, node string, a double, b double")
    for stop in ({"iters": 7}, {"iters": 90, "tol": 1e-3}, {"iters": 90, "tol": 1e-3, "norm": "max", "check_every": 1}):
        far, near = (rank.propagate(e, nodes, {"a": "a", "b": "b"}, rank.RankConfig(local_links=n, **stop)) for n in (0, 1000))
        assert far.dtypes == near.dtypes
        got = [{(r["snap"], r["node"]): (r["a"], r["b"]) for r in df.collect()} for df in (far, near)]
        assert got[0].keys() == got[1].keys() and max(abs(x - y) for k in got[0] for x, y in zip(got[0][k], got[1][k])) < 1e-14
    alone = rank.propagate(e.limit(0), nodes, {"a": "a"}, rank.RankConfig(local_links=1000)).collect()
    assert len(alone) == 40 and all(r["a"] == pytest.approx(0.15 * 0.05) for r in alone)
    assert not rank.propagate(e.limit(0), nodes.limit(0), {"a": "a"}, rank.RankConfig(local_links=1000)).collect()


def test_rounds_by_number_stop_alike(spark):
    """A graph beyond local_links goes through the rounds by number; scores, snapshots and missing ends as in the other plans."""
    rng = np.random.default_rng(6)
    links = sorted({(int(s), f"n{a}", f"n{b}") for s, a, b in zip(rng.choice([1, 4], 120), rng.integers(0, 20, 120), rng.integers(0, 22, 120)) if a != b})
    e = spark.createDataFrame(links, "snap int, src string, dst string")
    nodes = spark.createDataFrame([(s, f"n{i}", 0.05, 0.05 * (i % 3 == 0)) for s in (1, 4) for i in range(20) if s + i != 9], "snap int, node string, a double, b double")
    for stop in ({"iters": 7}, {"iters": 90, "tol": 1e-3}, {"iters": 90, "tol": 1e-3, "norm": "max", "check_every": 1}):
        far, near = (rank.propagate(e, nodes, {"a": "a", "b": "b"}, rank.RankConfig(local_links=10 * (n > 0), numbered_links=n, **stop)) for n in (0, 1000))
        assert far.dtypes == near.dtypes
        got = [{(r["snap"], r["node"]): (r["a"], r["b"]) for r in df.collect()} for df in (far, near)]
        assert len(got[0]) == 38 and got[0].keys() == got[1].keys() and max(abs(x - y) for k in got[0] for x, y in zip(got[0][k], got[1][k])) < 1e-14
    alone = rank.propagate(e.limit(0), nodes, {"a": "a"}, rank.RankConfig(numbered_links=1000)).collect()
    assert len(alone) == 38 and all(r["a"] == pytest.approx(0.15 * 0.05) for r in alone)
    assert not rank.propagate(e.limit(0), nodes.limit(0), {"a": "a"}, rank.RankConfig(numbered_links=1000)).collect()


def test_snapshots_go_through_the_rounds_side_by_side(spark, monkeypatch):
    """By number each snapshot has a task, and all stop together, as in one task; a snapshot alone would stop earlier."""
    rng = np.random.default_rng(11)
    links = [(s, f"n{a}", f"n{b}") for s, n in ((0, 300), (2, 90)) for a, b in {(int(a), int(b)) for a, b in rng.integers(0, 30, (n, 2)) if a != b}]
    e = spark.createDataFrame(links, "snap int, src string, dst string")
    nodes = spark.createDataFrame([(s, f"n{i}", 1 / 30, 0.1 * (i % 3 == 0)) for s in (0, 2) for i in range(30)], "snap int, node string, a double, b double")
    for norm in ("l1", "max"):
        config = rank.RankConfig(iters=200, tol=1e-4, norm=norm, check_every=8, numbered_links=1000)
        tasks, cut = [], rank.cut
        with monkeypatch.context() as m:
            m.setattr(rank, "cut", lambda df, label: (label == "numbered-scores" and tasks.append(df.rdd.getNumPartitions()), cut(df, label))[1])
            apart = rank.propagate(e, nodes, {"a": "a", "b": "b"}, config).collect()
            m.setattr(rank, "_at_once", lambda spark, n: False)
            alone = rank.propagate(e, nodes, {"a": "a", "b": "b"}, config).collect()
            dense = rank.propagate(e.where("snap = 0"), nodes.where("snap = 0"), {"a": "a", "b": "b"}, config).collect()
        assert tasks == [2, 1, 1]
        got, want, other = ({(r["snap"], r["node"]): (r["a"], r["b"]) for r in rows} for rows in (apart, alone, dense))
        assert got.keys() == want.keys() and len(got) == 60 and max(abs(x - y) for k in got for x, y in zip(got[k], want[k])) < 1e-14
        assert max(abs(x - y) for k in other for x, y in zip(other[k], want[k])) > 1e-12


def test_auc_of_spam_out_needs_no_features(spark, small):
    """The count of spam-like targets is that of the growth already; the features of all snapshots are not made for it."""
    workspace.forget()
    got = workloads.QUERIES["auc_spam_out_trade"](spark, small).collect()
    steps = {k[-1] for k in workspace._KEPT}
    assert "growth-0" in steps and not steps & {"enriched", "features-11"}
    w = workspace.Workspace(spark, small, "trade")
    rows = w.features().where("snap = 0").join(w.labelled(0).select("node", "y"), "node").toPandas()
    pos, neg = (rows["o_s_n"][rows["y"] == y].to_numpy() for y in (1, -1))
    want = np.mean((pos[:, None] > neg) + 0.5 * (pos[:, None] == neg))
    assert len(got) == 1 and got[0]["snap"] == 0 and got[0]["auc"] == pytest.approx(want, abs=1e-6)


@pytest.mark.parametrize("algo", ["PA", "PA1", "PA2"])
def test_models_side_by_side_equal_single_ones(algo):
    rng = np.random.default_rng(8)
    x = rng.random((700, 5)) * (rng.random((700, 1)) > 0.05)
    y = np.where(x @ [1, -1, 0.5, 0, -0.4] + rng.normal(size=700) * 0.2 > 0.1, 1.0, -1.0)
    masks, cs = np.array([[1, 1, 1, 1, 1], [0, 1, 1, 0, 1], [0, 0, 0, 0, 1], [1, 0, 1, 1, 0]]), np.array([0.001, 0.1, 2, 0.01])
    w, n = learn.pa_epochs_masked(x, y, masks, algo, cs, 4)
    for k, mask in enumerate(masks.astype(bool)):
        want, updates = learn.pa_epochs(x[:, mask], y, algo, cs[k], 4)
        assert n[k] == updates and w[k, mask] == pytest.approx(want, abs=1e-12) and not w[k, ~mask].any()


def test_fits_in_the_jvm(spark, monkeypatch):
    """Every fold has its own task, where the rows come in any order; the steps are those of numpy, in numpy's shuffles."""
    rng = np.random.default_rng(10)
    x = (rng.random((400, 17)) * (rng.random((400, 1)) > 0.05)).round(3)
    y = np.where(x[:, :3] @ [1, -1, 0.5] + rng.normal(size=400) * 0.2 > 0.2, 1, -1)
    rows = [(f"{i:03d}", i % 5, int(y[i]), x[i].tolist()) for i in rng.permutation(400).tolist()]
    df = spark.createDataFrame(rows, "ord string, fold int, y int, x array<double>")
    configs = [learn.LearnerConfig(feat.mask_name(d), "PA1", 0.01, 6, d) for d in feat.ABLATIONS]
    configs += [learn.LearnerConfig(f"{a}{b}", a, 0.5, 4, ("PR",), b, 3) for a in ("PA", "PA1", "PA2") for b in (False, True)]
    found = learn.fit_folds(df, configs, 5)
    assert found.select("fold", F.spark_partition_id().alias("task")).distinct().groupBy("task").count().where("count = 1").count() == 5
    got = {(r["config"], r["fold"]): r for r in found.collect()}
    monkeypatch.setattr(learn.jvm, "available", lambda spark: False)
    want = {(r["config"], r["fold"]): r for r in learn.fit_folds(df, configs, 5).collect()}
    assert set(got) == set(want) and len(got) == 5 * len(configs)
    for k, r in want.items():
        assert got[k]["w"] == pytest.approx(r["w"], abs=1e-10) and got[k]["n_samples"] == r["n_samples"] == 320
    f = np.array([int(r[1]) for r in sorted(rows)])
    alone, updates = learn.pa_epochs(x[f != 2], y[f != 2].astype(float), "PA1", 0.01, 6)
    assert got["All", 2]["w"] == pytest.approx(alone, abs=1e-10) and got["All", 2]["n_updates"] == updates


def test_nearest_by_tiles(spark, monkeypatch):
    """Copies, near copies, null, zero and broken vectors, over several blocks, against a plain reading."""
    rng = np.random.default_rng(9)
    base = rng.normal(size=(40, 4)).astype(np.float32)
    given = [*base, *base[:9], *base[:9], *base[:4], *(base[:9] * 2), *(base[:9] + np.float32(1e-7)), None, None, np.zeros(4, np.float32), np.array([1, np.nan, 0, 0], np.float32)]
    ids = rng.permutation(len(given)).tolist()
    df = spark.createDataFrame([(i, None if x is None else [float(v) for v in x]) for i, x in zip(ids, given)], "vec_id long, embedding array<float>")
    xs = {i: None if x is None or not np.isfinite(x).all() or not x.any() else x.astype(float).tolist() for i, x in zip(ids, given)}

    def cosine(a, b):
        if a is None or b is None:
            return -math.inf
        dot = na = nb = 0.0
        for p, q in zip(a, b):
            dot, na, nb = dot + p * q, na + p * p, nb + q * q
        return min(1.0, max(-1.0, dot / math.sqrt(na * nb)))

    want = {(a, b) for a in ids for b in sorted((b for b in ids if b != a), key=lambda b: (-cosine(xs[a], xs[b]), b))[:2]}
    for size in (7, 1000):
        monkeypatch.setattr(graphs, "BLOCK", size)
        assert {tuple(r) for r in graphs.knn_edges(df).collect()} == want
    assert not graphs.knn_edges(df.limit(0)).collect() and not graphs.knn_edges(df.limit(1)).collect()


def test_scores_that_rounding_parts_are_no_witness(spark):
    from linkrisk.operators import hijack

    sums = 0.1 + 0.2, 0.3  # equal but for rounding
    rows = [(0, "a", "b", -1.0, 0.4, 0.5, sums[0], sums[1]), (0, "a", "c", -1.0, sums[1], sums[0], 0.5, 0.4), (0, "a", "d", -1.0, 0.4, 0.5, 0.5, 0.4), (0, "a", "e", -1.0, 0.0, 0.5, 0.1, 0.0)]
    df = spark.createDataFrame(rows, "snap int, src string, dst string, rt_dst double, white_dst double, white_src double, spam_dst double, spam_src double")
    assert {r["witness"] for r in hijack.witness_edges(df).collect()} == {"d", "e"}
