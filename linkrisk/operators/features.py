"""The 17 inputs of the classifier: assembly, logarithms, scaling and ablation."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

OUT_W, OUT_S = ("o_w_n", "o_w_sum", "o_w_avg"), ("o_s_n", "o_s_sum", "o_s_avg")
IN_W, IN_S = ("i_w_n", "i_w_sum", "i_w_avg"), ("i_s_n", "i_s_sum", "i_s_avg")
FEATURES = ("pr", "white", "spam", "rt", *OUT_W, *OUT_S, *IN_W, *IN_S, "hijack")
GROUPS = {"PR": ("pr",), "W": ("white",), "S": ("spam",), "RT": ("rt",), "oW": OUT_W, "oS": OUT_S, "iW": IN_W, "iS": IN_S, "HJ": ("hijack",)}
#: The ablations, in the order of the published table.
ABLATIONS = ((), ("W",), ("S",), ("RT",), ("W", "S", "RT"), ("PR",), ("oW",), ("oS",), ("HJ",), ("oW", "oS", "HJ"), ("iW",), ("iS",), ("iW", "iS"))
#: Columns that look ahead of the snapshot that features describe.
LABEL_SIDE = ("y", "growth", "n_before", "n_after", "is_hijacked", "label")


def assert_no_leak(columns: Iterable[str]) -> None:
    bad = sorted(set(columns) & set(LABEL_SIDE))
    if bad:
        raise ValueError(f"label-side columns among the features: {bad}")


def assemble(scores: DataFrame, out: DataFrame, into: DataFrame) -> DataFrame:
    """(snap, node, measures, has_witness) from scores with rt and both sides' measures; nodes without links have zeros."""
    rows = scores.select("snap", "node", "pr", "white", "spam", "rt", "n_nodes", "n_white", "n_spam").join(out, ["snap", "node"], "left").join(into, ["snap", "node"], "left")
    measured = [c for c in FEATURES if c[:2] in ("o_", "i_")]
    return rows.fillna(0, measured).fillna(False, ["has_witness"])


def log_transform(features: DataFrame) -> DataFrame:
    """Logarithms of all but rt and hijack: floored ones for the three scores, log(1+x) for counts, sums and means."""
    size = F.col("n_nodes").cast("double") * F.col("n_nodes")
    floors = {"pr": F.lit(1e-3) / F.col("n_nodes"), "white": F.lit(1e-3) * F.greatest(F.col("n_white"), F.lit(1)) / size, "spam": F.lit(1e-3) * F.greatest(F.col("n_spam"), F.lit(1)) / size}
    changed = {c: F.ln(F.greatest(F.col(c), f)) for c, f in floors.items()} | {c: F.log1p(F.col(c).cast("double")) for c in FEATURES if c[:2] in ("o_", "i_")}
    return features.withColumns(changed)


def min_max(features: DataFrame, low: float = 0.0, high: float = 1.0, fit: DataFrame | None = None, columns: Iterable[str] = FEATURES) -> DataFrame:
    """Columns scaled into [low, high] by the least and largest value of a snapshot (of the rows of `fit`, if given); a
    constant column becomes low."""
    columns = tuple(columns)
    stats = (fit or features).groupBy("snap").agg(*[f(F.col(c).cast("double")).alias(f"{n}_{c}") for c in columns for n, f in (("lo", F.min), ("hi", F.max))])
    rows = features.join(F.broadcast(stats), "snap")  # one row a snapshot
    scaled = {c: F.lit(low) + (high - low) * F.coalesce(F.try_divide(F.col(c) - F.col(f"lo_{c}"), F.col(f"hi_{c}") - F.col(f"lo_{c}")), F.lit(0.0)) for c in columns}
    return rows.withColumns(scaled).drop(*stats.columns[1:])


def kept_features(drop: Iterable[str]) -> tuple[str, ...]:
    gone = {c for g in drop for c in GROUPS[g]}
    return tuple(c for c in FEATURES if c not in gone)


def ablate(features: DataFrame, drop: Iterable[str]) -> DataFrame:
    """Features without some groups; what was computed from them stays."""
    gone = {c for g in drop for c in GROUPS[g]}
    return features.drop(*gone)


def mask_name(drop: Iterable[str]) -> str:
    return "All" if not drop else ",".join(f"-{g}" for g in drop)
