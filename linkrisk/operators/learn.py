"""Online passive-aggressive learning: exact sequential fits in parallel over configurations and folds, incremental updates,
and parameter mixing where the samples exceed one task."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from py4j.java_gateway import JavaObject
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import _parse_datatype_string

from linkrisk.operators import jvm, metrics
from linkrisk.operators.features import FEATURES, assert_no_leak, kept_features
from linkrisk.plans.lineage import cut


@dataclass(frozen=True)
class LearnerConfig:
    """algo: "PA" (full steps), "PA1" (steps capped at c), "PA2" (steps damped by 1/(2c)). drop: feature groups left out."""

    name: str = "All"
    algo: str = "PA1"
    c: float = 0.001
    epochs: int = 30
    drop: tuple[str, ...] = ()
    bias: bool = False
    seed: int = 7


def pa_epochs(x: np.ndarray, y: np.ndarray, algo: str, c: float, epochs: int, seed: int = 7, w: np.ndarray | None = None) -> tuple[np.ndarray, int]:
    """(weights, updates). The first epoch takes the rows as they come, each later one a fresh shuffle that depends on the
    seed and the epoch alone. Zero vectors never update."""
    w = np.zeros(x.shape[1]) if w is None else w.astype(float).copy()
    square = (x * x).sum(axis=1)
    if algo == "PA":
        cap, extra = np.inf, 0.0
    elif algo == "PA1":
        cap, extra = c, 0.0
    elif algo == "PA2":
        cap, extra = np.inf, 1 / (2 * c)
    else:
        raise ValueError(algo)
    updates = 0
    for epoch in range(epochs):
        order = range(len(y)) if epoch == 0 else np.random.Generator(np.random.PCG64([seed, epoch])).permutation(len(y)).tolist()
        for i in order:
            loss = 1 - y[i] * x[i].dot(w)
            if loss > 0 and square[i] > 0:
                w += min(cap, loss / (square[i] + extra)) * y[i] * x[i]
                updates += 1
    return w, updates


#: Samples that pa_epochs_masked takes together, and rows that it shuffles into memory at once.
BLOCK, GATHERED = 32, 32 * 256


def pa_epochs_masked(x: np.ndarray, y: np.ndarray, masks: np.ndarray, algo: str, c: np.ndarray, epochs: int, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """(weights, updates) of pa_epochs for several models at once: model k sees the columns where masks[k] is 1 and has the
    aggressiveness c[k]. A block's steps solve step = f(margins before the block - products with earlier steps), which is
    iterated until nothing changes: one more step is final after each turn, so it ends and gives the sequential steps."""
    masks = masks.astype(float)
    c = np.asarray(c, float)[:, None]
    zero = np.zeros_like(c)
    if algo not in ("PA", "PA1", "PA2"):
        raise ValueError(algo)
    cap, extra = (c if algo == "PA1" else zero + np.inf), (1 / (2 * c) if algo == "PA2" else zero)
    w, updates, earlier = np.zeros(masks.shape), np.zeros(len(masks), np.int64), np.tril(np.ones((BLOCK, BLOCK)), -1)
    for epoch in range(epochs):
        order = None if epoch == 0 else np.random.Generator(np.random.PCG64([seed, epoch])).permutation(len(y))
        for at in range(0, len(y), GATHERED):
            some = slice(at, at + GATHERED) if order is None else order[at : at + GATHERED]
            xs = x[some]
            square = masks @ (xs * xs).T
            over = np.where(square > 0, square + extra, np.inf)
            xs = xs * y[some, None]
            for i in range(0, len(xs), BLOCK):
                b, s = xs[i : i + BLOCK], over[:, i : i + BLOCK]
                mine = masks[:, None, :] * b
                both = np.matmul(mine, b.T)
                both *= earlier[: len(b), : len(b)]
                lack = 1 - w @ b.T
                step = np.minimum(cap, np.maximum(0, lack) / s)
                while True:
                    new = np.minimum(cap, np.maximum(0, lack - np.matmul(both, step[:, :, None])[:, :, 0]) / s)
                    if np.array_equal(new, step):
                        break
                    step = new
                w += np.matmul(step[:, None, :], mine)[:, 0]
                updates += np.count_nonzero(step, axis=1)
    return w, updates


def order_key(seed: int = 7, node: str = "node") -> Column:
    return F.md5(F.concat(F.col(node), F.lit(f":{seed}")))


def hash_bucket(n: int, seed: int = 7, node: str = "node") -> Column:
    """0..n-1 from an md5 of the name; the same in other engines and for any layout."""
    return F.pmod(F.conv(F.substring(order_key(seed, node), 1, 8), 16, 10).cast("long"), F.lit(n))


#: Rows that one task fits exactly; beyond them the caller asks for parameter mixing.
MOST_ROWS = 5_000_000


def samples(df: DataFrame, k: int = 5, seed: int = 7, features: Iterable[str] = FEATURES) -> DataFrame:
    """SAMPLE(node, ord, fold, y, x) from rows with features and y, and with a fold if that is given already."""
    features = tuple(features)
    assert_no_leak(features)
    fold = F.col("fold") if "fold" in df.columns else hash_bucket(k, seed + 1)
    return df.select("node", order_key(seed).alias("ord"), fold.cast("int").alias("fold"), F.col("y").cast("int").alias("y"), F.array(*[F.col(c).cast("double") for c in features]).alias("x"))


def exact_folds(df: DataFrame, k: int = 5, seed: int = 7) -> DataFrame:
    """Folds whose sizes differ by one at most. Ranks come from counts of hash ranges, not from one global sort."""
    from pyspark.sql import Window

    bucket = F.substring(order_key(seed), 1, 2)
    rows = df.withColumn("ord_range", bucket).withColumn("ord", order_key(seed))
    counts = rows.groupBy("ord_range").agg(F.count("*").alias("n"))
    before = counts.select("ord_range", (F.sum("n").over(Window.orderBy("ord_range")) - F.col("n")).alias("before"), F.sum("n").over(Window.partitionBy()).alias("total"))  # 256 rows
    ranked = rows.join(F.broadcast(before), "ord_range").withColumn("rank", F.col("before") + F.row_number().over(Window.partitionBy("ord_range").orderBy("ord", "node")) - 1)
    big, size = F.pmod("total", F.lit(k)), F.floor(F.col("total") / k)
    fold = F.when(F.col("rank") < big * (size + 1), F.floor(F.col("rank") / (size + 1))).otherwise(big + F.floor(F.try_divide(F.col("rank") - big * (size + 1), size)))
    return ranked.withColumn("fold", fold.cast("int")).drop("ord_range", "ord", "before", "total", "rank")


def balance_negatives(df: DataFrame, ratio: float = 12.29, seed: int = 7) -> DataFrame:
    """Thins the negatives to about `ratio` for each positive by a threshold on an md5 bucket."""
    n = df.agg(F.count_if(F.col("y") == 1).alias("pos"), F.count_if(F.col("y") != 1).alias("neg"))
    share = F.col("pos") * ratio / F.greatest(F.col("neg"), F.lit(1))
    return df.join(F.broadcast(n)).where((F.col("y") == 1) | (hash_bucket(1_000_000, seed + 2) < share * 1_000_000)).drop("pos", "neg")


def _masks(configs: Iterable[LearnerConfig], features: tuple[str, ...]) -> dict[str, tuple[LearnerConfig, list[int]]]:
    return {c.name: (c, [i for i, f in enumerate(features) if not c.drop or f in kept_features(c.drop)]) for c in configs}


MODEL = "config string, fold int, w array<double>, n_updates long, n_samples long"


def fit_folds(sample: DataFrame, configs: list[LearnerConfig], folds: int, features: tuple[str, ...] = FEATURES, most_rows: int = MOST_ROWS) -> DataFrame:
    """MODEL(config, fold, w, n_updates, n_samples): one exact fit for each configuration and test fold, all in one job; masked
    features have weight 0. A sample goes to the tasks of the other folds, each of which fits all configurations; where a task
    would get more than most_rows it raises an error that names fit_mixed. Without a JVM at hand numpy takes the same steps."""
    masks = _masks(configs, features)
    tests = F.explode(F.filter(F.array(*[F.lit(f) for f in range(folds)]), lambda f: f != F.col("fold")))
    train = sample.select(tests.alias("test"), "ord", "y", "x")
    if jvm.available(sample.sparkSession):
        return _fit_folds_in_jvm(train, masks, folds, len(features), most_rows)

    def fit(key: tuple, rows: pa.Table) -> pa.Table:
        if rows.num_rows > most_rows:
            raise ValueError(f"{rows.num_rows} samples in one fit: use fit_mixed")
        order = pc.sort_indices(rows["ord"]).to_numpy()
        xs = rows["x"].combine_chunks()
        whole, y = xs.flatten().to_numpy(zero_copy_only=False).reshape(len(xs), -1)[order], rows["y"].to_numpy()[order].astype(float)
        del rows, xs
        alike: dict[tuple, list[str]] = {}
        for name, (c, _) in masks.items():
            alike.setdefault((c.algo, c.epochs, c.seed, c.bias), []).append(name)
        found = {}
        for (algo, epochs, seed, bias), names in alike.items():
            x = np.hstack([whole, np.ones((len(whole), 1))]) if bias else whole
            seen = np.zeros((len(names), x.shape[1]))
            for k, name in enumerate(names):
                seen[k, masks[name][1]] = 1
                seen[k, len(features) :] = 1
            if len(names) > 1:
                ws, ns = pa_epochs_masked(x, y, seen, algo, np.array([masks[n][0].c for n in names]), epochs, seed)
            else:
                kept = np.flatnonzero(seen[0])
                w, n = pa_epochs(x if len(kept) == x.shape[1] else x[:, kept], y, algo, masks[names[0]][0].c, epochs, seed)
                ws, ns = np.zeros(seen.shape), [n]
                ws[0, kept] = w
            found |= {name: (ws[k].tolist(), int(ns[k])) for k, name in enumerate(names)}
        columns = [list(masks), [key[0].as_py()] * len(masks), [found[n][0] for n in masks], [found[n][1] for n in masks], [len(y)] * len(masks)]
        return pa.table([pa.array(v, t) for v, t in zip(columns, (pa.string(), pa.int32(), pa.list_(pa.float64()), pa.int64(), pa.int64()), strict=True)], ["config", "fold", "w", "n_updates", "n_samples"])

    return train.groupBy("test").applyInArrow(fit, MODEL)


def _fit_folds_in_jvm(train: DataFrame, masks: dict[str, tuple[LearnerConfig, list[int]]], folds: int, width: int, most_rows: int) -> DataFrame:
    """The fits of fit_folds, sample by sample in the executors' JVM. Each fold has a task of its own."""
    spark = train.sparkSession
    kind = jvm.java_class(spark, "PassiveAggressive")
    fits = kind.getConstructors()[0].newInstance(_objects(spark, width, most_rows))
    alike: dict[tuple, list[str]] = {}
    for name, (c, _) in masks.items():
        if c.algo not in ("PA", "PA1", "PA2"):
            raise ValueError(c.algo)
        alike.setdefault((c.epochs, c.seed, c.bias), []).append(name)
    for (epochs, seed, bias), names in alike.items():
        own = [masks[n] for n in names]
        caps = [c.c if c.algo == "PA1" else float("inf") for c, _ in own]
        extras = [1 / (2 * c.c) if c.algo == "PA2" else 0.0 for c, _ in own]
        states = []
        for epoch in range(1, epochs):
            state = np.random.PCG64([seed, epoch]).state["state"]
            states += [(v >> at & (1 << 64) - 1) - (1 << 64) * (v >> at + 63 & 1) for v in (state["state"], state["inc"]) for at in (64, 0)]
        fits.add(names, caps, extras, [[*k, *[width] * bias] for _, k in own], width + bias, epochs, states)
    rows = train.select("test", "ord", "y", *[F.col("x")[i] for i in range(width)]).repartitionById(folds, "test").sortWithinPartitions("test", "ord")
    found = spark._jsparkSession.createDataFrame(rows._jdf.toJavaRDD().mapPartitions(fits), spark._jsparkSession.parseDataType(_parse_datatype_string(MODEL).json()))
    return DataFrame(found, spark)


def _objects(spark: SparkSession, *values: int) -> JavaObject:
    out = spark._jvm.java.lang.reflect.Array.newInstance(spark._jvm.java.lang.Class.forName("java.lang.Object"), len(values))
    for i, v in enumerate(values):
        out[i] = v
    return out


def margin(w: Column, x: Column) -> Column:
    """w.x; a weight beyond the features is a bias."""
    plain = F.aggregate(F.zip_with(x, F.slice(w, F.lit(1), F.size(x)), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
    return plain + F.when(F.size(w) > F.size(x), F.element_at(w, -1)).otherwise(0.0)


def score(sample: DataFrame, models: DataFrame, held_out: bool = True) -> DataFrame:
    """(config, fold, node, y, margin, predicted): each fold's samples by the model that has not seen them (or all samples by
    every model). Models are few and small."""
    m = models.select("config", F.col("fold").alias("model_fold"), "w")
    joined = sample.join(F.broadcast(m), F.col("fold") == F.col("model_fold")) if held_out else sample.join(F.broadcast(m))
    return joined.select("config", F.col("model_fold").alias("fold"), "node", "y", margin(F.col("w"), F.col("x")).alias("margin")).withColumn("predicted", F.when(F.col("margin") > 0, 1).otherwise(-1))


def cross_validate(df: DataFrame, configs: list[LearnerConfig], k: int = 5, seed: int = 7, features: tuple[str, ...] = FEATURES) -> DataFrame:
    """METRIC(config, fold, tp, fp, fn, tn, precision, recall, f1) over folds of equal size."""
    s = cut(samples(exact_folds(df, k, seed + 1), k, seed, features), "samples")
    return metrics.confusion(score(s, cut(fit_folds(s, configs, k, features), "models")), ["config", "fold"])


def cross_validate_by(df: DataFrame, name: str, fit_one: Callable[[DataFrame], list[float]], k: int = 5, seed: int = 7, features: tuple[str, ...] = FEATURES) -> DataFrame:
    """METRIC of a learner that makes weights from the samples outside a fold, over the same folds as cross_validate."""
    s = cut(samples(exact_folds(df, k, seed + 1), k, seed, features), "samples")
    models = [(name, f, fit_one(s.where(F.col("fold") != f))) for f in range(k)]
    return metrics.confusion(score(s, s.sparkSession.createDataFrame(models, "config string, fold int, w array<double>")), ["config", "fold"])


def grid_search(df: DataFrame, epochs: Iterable[int], cs: Iterable[float], k: int = 5) -> DataFrame:
    """(config, precision, recall, f1, pooled_f1) for every number of epochs and cap."""
    configs = [LearnerConfig(f"epochs={e},C={c:g}", "PA1", c, e) for e in epochs for c in cs]
    return metrics.over_folds(cross_validate(df, configs, k), ["config"])


def fit(df: DataFrame, config: LearnerConfig, features: tuple[str, ...] = FEATURES) -> DataFrame:
    """MODEL of one exact fit over all rows (fold -1 of one)."""
    return fit_folds(samples(df, 1, config.seed, features).withColumn("fold", F.lit(-1)), [config], 1, features)


def partial_fit(w: list[float] | None, batch: DataFrame, config: LearnerConfig, features: tuple[str, ...] = FEATURES) -> list[float]:
    """Weights after one more pass over new samples (a bounded batch, in md5 order)."""
    rows = samples(batch, 1, config.seed, features).orderBy("ord").select("y", "x").toPandas()
    if not len(rows):
        return list(w) if w is not None else [0.0] * len(features)
    x = np.stack(rows["x"].to_numpy())
    return pa_epochs(x, rows["y"].to_numpy(float), config.algo, config.c, 1, config.seed, None if w is None else np.array(w))[0].tolist()


def fit_mixed(df: DataFrame, config: LearnerConfig, rounds: int = 10, features: tuple[str, ...] = FEATURES) -> list[float]:
    """Parameter mixing: in each round every partition runs `epochs` passes from the common weights; their mean, weighted by
    rows, is the next start. Only weights come to the driver."""
    s = cut((df if "x" in df.columns else samples(df, 1, config.seed, features)).select("ord", "y", "x"), "samples")
    w = np.zeros(len(features))
    for r in range(rounds):
        start = w

        def run(batches: Iterator[pd.DataFrame], start: np.ndarray = start, r: int = r) -> Iterator[pd.DataFrame]:
            parts = [b for b in batches if len(b)]
            if parts:
                rows = pd.concat(parts).sort_values("ord", kind="stable")
                x, y = np.stack(rows["x"].to_numpy()), rows["y"].to_numpy(float)
                fitted = pa_epochs(x, y, config.algo, config.c, config.epochs, config.seed + r, start)[0]
                yield pd.DataFrame({"w": [fitted.tolist()], "n": [len(y)]})

        got = s.mapInPandas(run, "w array<double>, n long").collect()  # one row of weights a partition
        if got:
            w = np.average([g["w"] for g in got], axis=0, weights=[g["n"] for g in got])
    return w.tolist()


def offline_max_margin(df: DataFrame, features: tuple[str, ...] = FEATURES, reg: float = 0.01) -> list[float]:
    """The offline baseline: weights of a linear support vector machine."""
    from pyspark.ml.classification import LinearSVC
    from pyspark.ml.functions import array_to_vector

    rows = (df if "x" in df.columns else samples(df, 1, 7, features)).select(array_to_vector("x").alias("features"), ((F.col("y") + 1) / 2).alias("label"))
    return LinearSVC(regParam=reg, maxIter=50, fitIntercept=False).fit(rows).coefficients.toArray().tolist()
