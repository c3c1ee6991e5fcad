"""The worked examples and formulas, against numbers computed by hand or by NumPy."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from linkrisk.operators import features as feat
from linkrisk.operators import graphs, hijack, labels, learn, metrics, neighbors, rank, scc, seeds, trust

T0 = [("w1", "w2"), ("w2", "g"), ("w2", "w1"), ("g", "w1"), ("g", "s1"), ("s1", "s2"), ("s2", "s1"), ("s2", "s3"), ("h", "w2"), ("h", "s3")]
T1 = [*T0, ("g", "s2"), ("g", "s3"), ("h", "s1")]
NODES = ["g", "h", "s1", "s2", "s3", "w1", "w2"]


@pytest.fixture(scope="module")
def tiny(spark):
    edges = spark.createDataFrame([(t, a, b) for t, e in enumerate((T0, T1)) for a, b in e], "snap int, src string, dst string")
    nodes = spark.createDataFrame([(t, n) for t in (0, 1) for n in NODES], "snap int, node string")
    seed = spark.createDataFrame([(t, n, k) for t in (0, 1) for n, k in (("w1", "white"), ("s1", "spam"), ("s2", "spam"), ("nowhere", "spam"))], "snap int, node string, kind string")
    config = rank.RankConfig(iters=20)
    scores = rank.all_scores(edges, nodes, seed, config).cache()
    return edges, nodes, seed, config, scores, trust.relative_trust(scores).cache()


def test_mass_leaks_at_dangling_nodes(spark):
    edges = spark.createDataFrame([(0, a, b) for a, b in ("ab", "bc", "ca", "ac", "cd")], "snap int, src string, dst string")
    nodes = spark.createDataFrame([(0, n) for n in "abcd"], "snap int, node string")
    pr = {r["node"]: r["pr"] for r in rank.pagerank(edges, nodes, rank.RankConfig(iters=20)).collect()}
    assert pr == pytest.approx({"a": 0.100624, "b": 0.08027, "c": 0.148508, "d": 0.100624}, abs=2e-6)
    assert sum(pr.values()) == pytest.approx(0.430026, abs=1e-6)
    for policy in ("uniform", "jump"):
        kept = rank.pagerank(edges, nodes, rank.RankConfig(iters=20, dangling=policy)).agg(F.sum("pr")).first()[0]
        assert abs(kept - 1) < 1e-9


def test_scores_and_trust(tiny):
    got = {r["node"]: r for r in tiny[5].where("snap = 0").collect()}
    want = {"g": (0.071059, 0.016005, 0, 6.664709), "h": (0.021429, 0, 0, 0), "s1": (0.095219, 0.010691, 0.047809, -0.804685), "s2": (0.102433, 0.009114, 0.062066, -1.225224), "s3": (0.074105, 0.003882, 0.02638, -1.223237), "w1": (0.101281, 0.044243, 0, 7.681508), "w2": (0.11669, 0.037629, 0, 7.519585)}
    for node, values in want.items():
        assert [got[node][c] for c in ("pr", "white", "spam", "rt")] == pytest.approx(values, abs=2e-6)
    later = {r["node"]: r["rt"] for r in tiny[5].where("snap = 1").collect()}
    assert later == pytest.approx({"g": 6.515672, "h": 0, "s1": -1.293604, "s2": -1.293094, "s3": -0.699013, "w1": 7.533314, "w2": 7.371015}, abs=2e-6)


def test_features_hijack_and_growth(tiny):
    edges, nodes, _, _, _, rt = tiny
    enriched = neighbors.enrich(edges, rt)
    rows = hijack.score(feat.assemble(rt, neighbors.out_features(enriched), neighbors.in_features(enriched)), 1.0).cache()
    got = {(r["snap"], r["node"]): r for r in rows.collect()}
    assert [got[0, "g"][c] for c in ("o_w_n", "o_s_n", "o_w_sum", "o_s_sum", "hijack")] == pytest.approx([1, 1, 7.681508, 0.804685, 1.545298], abs=2e-6)
    assert got[1, "g"]["hijack"] == pytest.approx(3.094035, abs=2e-6) and got[0, "h"]["hijack"] == 0 and got[0, "s1"]["hijack"] == 0
    assert got[0, "s3"]["o_w_n"] == 0 and got[0, "s3"]["o_w_avg"] == 0
    assert {(r["node"], r["witness"]) for r in hijack.witness_edges(enriched).where("snap = 1").collect() if r["node"] == "g"} == {("g", "s1"), ("g", "s2"), ("g", "s3")}
    counts = labels.spam_out(edges, rt)
    grown = {r["node"]: r["growth"] for r in labels.growth(counts, labels.population(edges, counts, 0), 0).collect()}
    assert (grown["g"], grown["h"], grown["s2"]) == (2, 1, 0)
    g = labels.growth(counts, labels.population(edges, counts, 0), 0)
    emit = lambda eps, strict=False: {r["node"] for r in labels.emitters(g, eps, strict).where("y = 1").collect()}
    assert emit(1) == {"g", "h"} and emit(2) == {"g"} and emit(2, True) == set() and emit(99) == set()
    parts = {r["node"]: r for r in labels.decomposition(edges, rt, 0).collect()}
    assert all(parts[n]["new_links"] + parts[n]["vanished_links"] + parts[n]["flipped_links"] == grown[n] for n in ("g", "h", "s2"))
    # a larger smoothing never raises the score, and 0 gives the product of means
    h = [hijack.score(rows.drop("hijack"), lam).where("snap = 1 and node = 'g'").first()["hijack"] for lam in (0.0, 1.0, 11.0)]
    r = got[1, "g"]
    assert h[0] > h[1] > h[2] and h[0] == pytest.approx(r["o_w_avg"] * r["o_s_avg"])


def test_seed_normalisation_changes_nothing_after_the_correction(tiny):
    edges, nodes, seed, config, scores, rt = tiny
    other = rank.seed_normalised(edges, nodes, seed, config).join(scores.select("snap", "node", "n_nodes", "n_white", "n_spam"), ["snap", "node"])
    both = trust.relative_trust(other, normalised=True).select("snap", "node", F.col("rt").alias("rt2")).join(rt, ["snap", "node"])
    assert both.agg(F.max(F.abs(F.col("rt") - F.col("rt2")))).first()[0] < 1e-9


def test_linear_solution_superposition_and_reach(spark, small):
    from linkrisk.plans.workspace import Workspace

    w = Workspace(spark, small, "trade", rank.RankConfig(iters=86))
    rows = w.scores().where("snap = 0").toPandas()
    edges = w.edges().where("snap = 0").toPandas()
    at = {n: i for i, n in enumerate(rows["node"])}
    n = len(at)
    t = np.zeros((n, n))
    for a, group in edges.groupby("src"):
        for b in group["dst"]:
            t[at[b], at[a]] = 1 / len(group)
    seed = w.seeds().where("snap = 0").toPandas().set_index("node")["kind"]
    for column, jump in (("pr", np.ones(n)), ("white", np.array([seed.get(x) == "white" for x in rows["node"]], float)), ("spam", np.array([seed.get(x) == "spam" for x in rows["node"]], float))):
        exact = np.linalg.solve(np.eye(n) - 0.85 * t, 0.15 * jump / n)
        assert np.abs(exact - rows[column]).max() < 1e-6
    assert (rows["white"] + rows["spam"] <= rows["pr"] + 1e-12).all() and rows["pr"].sum() <= 1 + 1e-9
    reached = {r["node"] for r in rank.reach(w.edges(), w.seeds().where("kind = 'white'"), 86).where("snap = 0").collect()}
    assert reached == set(rows["node"][rows["white"] > 0])


def test_counts_are_conserved(spark, small):
    from linkrisk.plans.workspace import Workspace

    w = Workspace(spark, small, "handoff")
    f = w.features().toPandas()
    degree = graphs.degrees(w.edges()).toPandas().set_index(["snap", "node"])
    for r in f.itertuples():
        d = degree.loc[(r.snap, r.node)] if (r.snap, r.node) in degree.index else {"out_deg": 0, "in_deg": 0}
        assert r.o_w_n + r.o_s_n == d["out_deg"] and r.i_w_n + r.i_s_n == d["in_deg"]
    into_bad = w.enriched().where("rt_dst < 0").count()
    assert f["o_s_n"].sum() == into_bad


def test_passive_aggressive_replay():
    x, y = np.array([[1, 0], [1, 1], [0, 1], [1, 0]], float), np.array([1, -1, 1, 1], float)
    assert learn.pa_epochs(x, y, "PA", 1, 1)[0].tolist() == [1, 1]
    assert learn.pa_epochs(x, y, "PA1", 0.1, 1)[0] == pytest.approx([0.1, 0])
    assert learn.pa_epochs(x, y, "PA1", 1e9, 3)[0] == pytest.approx(learn.pa_epochs(x, y, "PA", 1, 3)[0])
    assert learn.pa_epochs(x, y, "PA1", 0, 3)[0].tolist() == [0, 0]
    w, n = learn.pa_epochs(np.array([[3.0, 4.0], [0, 0]]), np.array([1.0, -1]), "PA", 1, 1)
    assert w @ [3, 4] == pytest.approx(1) and n == 1
    assert learn.pa_epochs(np.array([[3.0, 4.0]]), np.array([1.0]), "PA2", 0.5, 1)[0] @ [3, 4] < 1


def test_learners_on_planted_labels(spark):
    rng = np.random.default_rng(42)
    x = rng.uniform(0, 1, (1500, 17)) - 0.5
    w = rng.normal(size=17)
    keep = np.abs(x @ w) > 0.15
    x, y = x[keep], np.sign(x[keep] @ w).astype(int)
    y[rng.random(len(y)) < 0.05] *= -1
    df = spark.createDataFrame([(f"n{i}", int(y[i]), *map(float, x[i])) for i in range(len(y))], "node string, y int, " + ", ".join(f"{c} double" for c in feat.FEATURES))
    by = {r["config"]: r for r in metrics.over_folds(learn.cross_validate(df, [learn.LearnerConfig("PA1", "PA1", 0.01, 20), learn.LearnerConfig("PA", "PA", 1, 20)]), ["config"]).collect()}
    assert by["PA1"]["f1"] > 0.9 and by["PA1"]["f1"] >= by["PA"]["f1"]
    mixed = learn.fit_mixed(df.repartition(4), learn.LearnerConfig("m", "PA1", 0.01, 3), 8)
    model = spark.createDataFrame([("m", -1, mixed)], "config string, fold int, w array<double>")
    assert metrics.confusion(learn.score(learn.samples(df), model, False), ["config"]).first()["f1"] > by["PA1"]["f1"] - 0.05
    sizes = [r["count"] for r in learn.exact_folds(df).groupBy("fold").count().collect()]
    assert len(sizes) == 5 and max(sizes) - min(sizes) <= 1
    one_class = df.where("y = 1")
    assert metrics.over_folds(learn.cross_validate(one_class, [learn.LearnerConfig()]), ["config"]).first()["recall"] > 0.9
    thin = learn.balance_negatives(df.withColumn("y", F.when(F.col("pr") > 0.45, 1).otherwise(-1)), 3.0).groupBy("y").count().collect()
    n = {r["y"]: r["count"] for r in thin}
    assert 2 < n[-1] / n[1] < 4
    with pytest.raises(ValueError):
        learn.samples(df, features=("pr", "growth"))


def test_scaling_edge_cases(spark):
    rows = spark.createDataFrame([(0, "a", 1.0, 5.0), (0, "b", 3.0, 5.0), (1, "a", 2.0, 0.0)], "snap int, node string, p double, q double")
    got = {(r["snap"], r["node"]): (r["p"], r["q"]) for r in feat.min_max(rows, columns=("p", "q")).collect()}
    assert got == {(0, "a"): (0, 0), (0, "b"): (1, 0), (1, "a"): (0, 0)}
    assert len(feat.FEATURES) == 17 and len(feat.ABLATIONS) == 13 and feat.mask_name(()) == "All" and len(feat.kept_features(("oW", "oS", "HJ"))) == 10


def test_components(spark):
    links = [("a", "b"), ("b", "c"), ("c", "a"), ("c", "d"), ("d", "e"), ("e", "f"), ("f", "d"), ("f", "t")]
    e = spark.createDataFrame(links, "src string, dst string")
    for local in (10**6, 3):
        got = {r["node"]: r["comp"] for r in scc.components(e, local_edges=local).collect()}
        assert got == {"a": "a", "b": "a", "c": "a", "d": "d", "e": "d", "f": "d", "t": "t"}
    assert sorted(r["size"] for r in scc.sizes(scc.components(e)).collect()) == [1, 3, 3]
    rng = np.random.default_rng(3)
    pairs = sorted({(int(a), int(b)) for a, b in rng.integers(0, 40, (70, 2)) if a != b})
    reach = np.eye(40, dtype=bool)
    for a, b in pairs:
        reach[a, b] = True
    for k in range(40):
        reach |= reach[:, k : k + 1] & reach[k]
    want = {i: int(np.flatnonzero(reach[i] & reach[:, i])[0]) for i in {x for p in pairs for x in p}}
    df = spark.createDataFrame(pairs, "src long, dst long")
    assert {r["node"]: r["comp"] for r in scc.components(df).collect()} == want
    assert {r["node"]: r["comp"] for r in scc.components(df, local_edges=5).collect()} == want


def test_seeds_and_weights(spark):
    nodes = spark.createDataFrame([(0, "cheap-pills.org"), (0, "x.org"), (0, "y.com")], "snap int, node string")
    got = {(r["node"], r["kind"]) for r in seeds.resolve(seeds.by_suffix(nodes, [".org"]), seeds.by_keyword(nodes)).collect()}
    assert got == {("cheap-pills.org", "spam"), ("x.org", "white")}
    e = spark.createDataFrame([(0, "x.org", "y.com")], "snap int, src string, dst string")
    plain = {r["node"]: r["pr"] for r in rank.pagerank(e, nodes).collect()}
    less = {r["node"]: r["pr"] for r in rank.discounted_pagerank(e, nodes, spark.createDataFrame([("x.org",)], "node string")).collect()}
    assert less["y.com"] < plain["y.com"] and less["x.org"] == plain["x.org"]
    numbers = {r["node"]: r["nid"] for r in graphs.encode(nodes).collect()}
    assert numbers == {"cheap-pills.org": 0, "x.org": 1, "y.com": 2}


def test_published_arithmetic():
    assert [round(trust.delta(*p), 3) for p in ((4563, 306026), (5171, 303851), (5183, 315472))] == [-4.206, -4.073, -4.109]
    assert round(100 * 1302210 / 1418667, 2) == 91.79 and round(100 * 841432 / 898779, 2) == 93.62
    assert round(66637 / (133268 + 752414), 2) == 0.08 and round(34581 / (81111 + 1107816), 2) == 0.03
    assert round((133268 + 752414 - 66637) / 66637, 2) == 12.29
    rows = {"All": (0.725, 0.631, 0.675), "-W": (0.715, 0.62, 0.663), "-PR": (0.686, 0.572, 0.624), "-oS": (0.67, 0.637, 0.653), "-HJ": (0.721, 0.63, 0.672)}
    assert all(abs(2 * p * r / (p + r) - f) < 0.0015 for p, r, f in rows.values())
    assert math.ceil(math.log(1e-6) / math.log(0.85)) == 86


def test_peel_query_goes_through_all_rounds(spark, small, monkeypatch):
    from linkrisk.plans import workloads

    def complete(nodes):
        return [(a, b) for a in nodes for b in nodes if a != b]

    core, farm = range(12), range(20, 25)
    bridge = [(a, 30) for a in core[:3]] + [(30, b) for b in farm[:3]] + [(b, 31) for b in farm[:3]] + [(31, a) for a in core[:3]]
    links = spark.createDataFrame(complete(core) + complete(farm) + bridge, "src long, dst long")
    monkeypatch.setattr(workloads, "_knn", lambda *_: links)
    got = workloads.QUERIES["scc_peel_knn"](spark, small).collect()
    assert [(r["round"], r["size"], r["n"]) for r in got] == [(6, 5, 1)]


def test_nearest_vectors_by_short_products():
    """Products of single precision leave a few vectors to compare in full; crowds of near copies are told apart all the same."""
    rng = np.random.default_rng(12)
    x = rng.normal(size=(900, 16))
    x[300:600] = x[0] + 1e-7 * rng.normal(size=(300, 16))  # closer to each other than single precision tells
    x[600:700] = x[1] * (1 + 1e-3 * np.arange(100))[:, None] + 1e-5 * rng.normal(size=(100, 16))
    ids = rng.permutation(900).astype(np.int64)
    kinds = []

    class Seen(np.ndarray):
        def __matmul__(self, other):
            kinds.append((self.dtype.name, len(self)))
            return np.asarray(self) @ np.asarray(other)

    src, dst, cosine = graphs.nearest_of_tile(ids, x.view(Seen), ids, x, 2)
    n = np.sqrt((x * x).sum(axis=1))
    near = (x @ x.T) / np.outer(n, n)
    np.fill_diagonal(near, -np.inf)
    best = -np.sort(-near, axis=1)[:, :2]
    place = np.argsort(ids)
    for s in range(900):
        mine = np.flatnonzero(np.asarray(src) == ids[s])
        assert len(mine) == 2 and near[s, place[np.asarray(dst)[mine]]] == pytest.approx(best[s], abs=1e-14)
    assert sum(n for kind, n in kinds if kind == "float32") == 900 and 0 < sum(n for kind, n in kinds if kind == "float64") < 450
