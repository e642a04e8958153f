"""Full-batch gradient descent on squared loss: the learner that can't forget cheaply, for contrast."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def gradient(rows: DataFrame, w: list[float], features: list[str], target: str = "y") -> tuple[list[float], int, int]:
    """Gradient, number of rows and number of rows with a residual other than 0, in one aggregation."""
    residual = sum((F.col(f) * F.lit(v) for f, v in zip(features, w)), F.lit(0.0)) - F.col(target)
    r = rows.agg(F.count(F.lit(1)).alias("m"), F.sum((residual != 0).cast("bigint")).alias("live"), *[F.sum(residual * F.col(f)).alias(f"g{k}") for k, f in enumerate(features)]).first()
    return [float(r[f"g{k}"] or 0.0) for k in range(len(features))], int(r["m"]), int(r["live"] or 0)


def iterates(rows: DataFrame, features: list[str], steps: int, rate: float, target: str = "y") -> list[tuple[int, list[float], int, int]]:
    """(step, weights, rows, rows that have an edge into the step); one round trip to the driver a step."""
    w, out = [0.0] * len(features), []
    for t in range(1, steps + 1):
        g, m, live = gradient(rows, w, features, target)
        w = [v - rate * x / max(1, m) for v, x in zip(w, g)]
        out.append((t, list(w), m, live))
    return out


def naive_forget(rows: DataFrame, gone: DataFrame, features: list[str], steps: int, rate: float, target: str = "y") -> list[tuple[int, float]]:
    """(step, largest weight difference to retraining) when the withdrawn rows' gradients along the old path are subtracted and nothing else changes. The first
    step agrees; later ones don't, since the remaining rows' gradients depend on the old weights."""
    rest = rows.exceptAll(gone)
    w, own, true, out = [0.0] * len(features), [0.0] * len(features), [0.0] * len(features), []
    for t in range(1, steps + 1):
        g, m, _ = gradient(rows, w, features, target)
        gg, mg, _ = gradient(gone, w, features, target)
        gr, mr, _ = gradient(rest, true, features, target)
        own = [v - rate * (x - y) / max(1, m - mg) for v, x, y in zip(own, g, gg)]
        w = [v - rate * x / max(1, m) for v, x in zip(w, g)]
        true = [v - rate * x / max(1, mr) for v, x in zip(true, gr)]
        out.append((t, float(np.abs(np.array(own) - np.array(true)).max())))
    return out
