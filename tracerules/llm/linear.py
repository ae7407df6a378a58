"""Linear models in numpy: trained on the driver from a bounded sample of labelled rows, deterministic."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def held_out_by_crc(id_col: str, mod: int, remainder: int) -> Column:
    """True where the CRC-32 of the id's text leaves the remainder."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(mod)) == remainder, F.lit(False))


def bounded_sample(rows: DataFrame, id_col: str, most: int) -> DataFrame:
    """At most ``most`` rows, those with the least hashed ids; the same rows in every run."""
    return rows.orderBy(F.xxhash64(id_col), id_col).limit(most)


def taught(docs: DataFrame, chosen: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """One row for each id of the bounded ``chosen``: its columns and its text.

    Of an id's several texts the one with the least hash teaches, so that rows that
    repeat an id can't make the sample larger than its bound."""
    own = docs.select(F.col(f"`{id_col}`").cast("long").alias("__id"), F.coalesce(F.col(f"`{text_col}`"), F.lit("")).alias("text"))
    return own.join(F.broadcast(chosen), "__id").groupBy(*chosen.columns).agg(F.min_by("text", F.xxhash64("text")).alias("text"))


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1.0 / (1.0 + np.exp(-np.clip(z, -35, 35)))


def times(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Product in the matrix's own precision, so that no widened copy of it is made."""
    return (x @ w.astype(x.dtype)).astype(float)


def descended(loss_grad, w: np.ndarray, steps: int) -> np.ndarray:
    """Accelerated gradient descent with backtracking and restarts."""
    rate, best, at, t = 1.0, w, w, 1.0
    for _ in range(steps):
        loss, grad = loss_grad(at)
        g2 = float(grad @ grad)
        if g2 < 1e-12:
            break
        while True:
            new = at - rate * grad
            if loss_grad(new)[0] <= loss - 0.5 * rate * g2 or rate < 1e-9:
                break
            rate *= 0.5
        step = new - best
        if float(step @ grad) > 0:
            at, t = new, 1.0
        else:
            t2 = (1 + (1 + 4 * t * t) ** 0.5) / 2
            at, t = new + ((t - 1) / t2) * step, t2
        best, rate = new, rate * 1.2
    return best


def class_weights(y: np.ndarray) -> np.ndarray:
    """Weights that give both classes half of the loss."""
    return np.where(y > 0, 0.5 / max(1, int((y > 0).sum())), 0.5 / max(1, int((y <= 0).sum())))


def logistic(x: np.ndarray, y: np.ndarray, l2: float = 1e-4, steps: int = 120) -> np.ndarray:
    """Weights, bias last, for a logistic loss that weighs both classes alike, with a ridge on all but the bias."""
    sign, weight = np.where(y > 0, 1.0, -1.0), class_weights(y)

    def f(w: np.ndarray) -> tuple[float, np.ndarray]:
        m = sign * (times(x, w[:-1]) + w[-1])
        r = -sign * weight * sigmoid(-m)
        return float(weight @ np.logaddexp(0, -m)) + 0.5 * l2 * float(w[:-1] @ w[:-1]), np.append(times(x.T, r) + l2 * w[:-1], r.sum())

    return descended(f, np.zeros(x.shape[1] + 1), steps) if len(y) else np.zeros(x.shape[1] + 1)


def linear_svm(x: np.ndarray, y: np.ndarray, l2: float = 1e-4, steps: int = 120) -> np.ndarray:
    """Weights, bias last, for a squared hinge loss that weighs both classes alike."""
    sign, weight = np.where(y > 0, 1.0, -1.0), class_weights(y)

    def f(w: np.ndarray) -> tuple[float, np.ndarray]:
        slack = np.maximum(0.0, 1.0 - sign * (times(x, w[:-1]) + w[-1]))
        r = -2 * weight * sign * slack
        return float(weight @ slack**2) + 0.5 * l2 * float(w[:-1] @ w[:-1]), np.append(times(x.T, r) + l2 * w[:-1], r.sum())

    return descended(f, np.zeros(x.shape[1] + 1), steps)
