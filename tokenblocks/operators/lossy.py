"""A lossy coder for numeric and categorical columns: trees predict values within a tolerance, misses are stored.

A tree is fitted on a bounded sample at the driver, applied as one CASE expression, and needs no second pass. Lossless
mode adds the residuals.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass
class Node:
    value: float | str
    feature: str | None = None
    cut: float = 0.0
    low: Node | None = None
    high: Node | None = None


def _misses(y: np.ndarray, tolerance: float) -> tuple[int, float]:
    """Values outside the best window of twice the tolerance, and its middle."""
    s = np.sort(y)
    ends = np.searchsorted(s, s + 2 * tolerance, "right")
    k = int(np.argmax(ends - np.arange(len(s))))
    return len(s) - int(ends[k] - k), float((s[k] + s[int(ends[k]) - 1]) / 2)


def fit(x: dict[str, np.ndarray], y: np.ndarray, tolerance: float, depth: int = 5, least: int = 16) -> Node:
    """A tree that leaves few values outside the tolerance."""
    lost, middle = _misses(y, tolerance)
    node = Node(middle)
    if not depth or len(y) < 2 * least or not lost:
        return node
    best = (lost, None, 0.0)
    for name, v in x.items():
        for cut in np.unique(np.quantile(v, np.linspace(0.1, 0.9, 9))):
            low = v <= cut
            if least <= low.sum() <= len(y) - least:
                both = _misses(y[low], tolerance)[0] + _misses(y[~low], tolerance)[0]
                if both < best[0]:
                    best = (both, name, float(cut))
    if best[1] is None:
        return node
    low = x[best[1]] <= best[2]
    node.feature, node.cut = best[1], best[2]
    node.low = fit({k: v[low] for k, v in x.items()}, y[low], tolerance, depth - 1, least)
    node.high = fit({k: v[~low] for k, v in x.items()}, y[~low], tolerance, depth - 1, least)
    return node


def expression(node: Node) -> Column:
    if node.feature is None:
        return F.lit(node.value)
    return F.when(F.col(node.feature) <= node.cut, expression(node.low)).otherwise(expression(node.high))


def tree_code(df: DataFrame, target: str, features: list[str], tolerance: float, order: list[str], sample_rows: int = 5000, lossless: bool = False) -> tuple[DataFrame, Node]:
    """df with <target>_pred, <target>_exception (null where the prediction is within the tolerance), <target>_out and,
    in lossless mode, <target>_residual."""
    sample = df.orderBy(*order).limit(sample_rows).select(target, *features).toPandas()
    tree = fit({f: sample[f].to_numpy(float) for f in features}, sample[target].to_numpy(float), tolerance)
    pred = expression(tree).cast("double")
    out = df.withColumn(f"{target}_pred", pred)
    miss = F.abs(F.col(target) - F.col(f"{target}_pred")) > tolerance
    out = out.withColumn(f"{target}_exception", F.when(miss | F.col(target).isNull(), F.col(target)))
    out = out.withColumn(f"{target}_out", F.when(miss, F.col(target)).when(F.col(target).isNotNull(), F.col(f"{target}_pred")))
    if lossless:
        out = out.withColumn(f"{target}_residual", F.when(~miss, F.col(target) - F.col(f"{target}_pred")))
    return out, tree


def categorical_code(df: DataFrame, target: str, by: str) -> DataFrame:
    """Each value predicted by the mode of its group, of which null is one: <target>_pred, <target>_missed, and
    <target>_exception, the value where it was missed, so that the coding is lossless."""
    group = "__group"
    counts = df.groupBy(F.col(by).alias(group), target).agg(F.count("*").alias("__n"))
    mode = counts.groupBy(group).agg(F.max_by(target, F.struct("__n", target)).alias(f"{target}_pred"))
    out = df.join(mode, F.col(by).eqNullSafe(F.col(group)), "left").drop(group)
    missed = ~F.col(target).eqNullSafe(F.col(f"{target}_pred"))
    return out.withColumns({f"{target}_missed": missed, f"{target}_exception": F.when(missed, F.col(target))})


def categorical_decode(target: str) -> Column:
    return F.when(F.col(f"{target}_missed"), F.col(f"{target}_exception")).otherwise(F.col(f"{target}_pred"))
