"""Linear combination of features with an L1 penalty, chosen by cross-validation, and refitted on the relevant ones."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def filled(df: DataFrame, features: list[str]) -> DataFrame:
    """Missing or non-finite values become the worst (least) of their feature: features are larger for better pairs."""
    bad = lambda c: F.col(c).isNull() | F.isnan(c) | (F.abs(F.col(c)) == float("inf"))
    worst = df.agg(*[F.min(F.when(~bad(c), F.col(c))).alias(c) for c in features]).first()
    return df.withColumns({c: F.when(bad(c), F.lit(worst[c] if worst[c] is not None else 0.0)).otherwise(F.col(c)) for c in features})


@dataclass
class Moments:
    """Sums of all products of (1, features, target), all that least squares with an L1 penalty need of the rows."""

    features: list[str]
    sums: np.ndarray

    def __sub__(self, other: Moments) -> Moments:
        return Moments(self.features, self.sums - other.sums)

    def only(self, features: list[str]) -> Moments:
        at = [0, *[1 + self.features.index(c) for c in features], -1]
        return Moments(features, self.sums[np.ix_(at, at)])

    def spread(self) -> np.ndarray:
        """Population deviation of each feature; 0 where rounding is all there is."""
        n = self.sums[0, 0]
        mean, square = self.sums[0, 1:-1] / n, np.diag(self.sums)[1:-1] / n
        var = square - mean**2
        return np.sqrt(np.where(var > 1e-14 * square, var, 0.0))

    def weights(self, reg: float) -> np.ndarray:
        """Intercept and weights at the least of half the mean squared error plus ``reg`` times the sum of standardised weights' sizes."""
        n, sd = self.sums[0, 0], self.spread()
        mean = self.sums[0, 1:] / n
        cov = self.sums[1:, 1:] / n - np.outer(mean, mean)
        live = sd > 0
        a, c = cov[:-1, :-1][np.ix_(live, live)] / np.outer(sd[live], sd[live]), cov[:-1, -1][live] / sd[live]
        b = np.linalg.lstsq(a, c, rcond=1e-12)[0] if reg == 0 else descend(a, c, reg)
        w = np.zeros(len(sd))
        w[live] = b / sd[live]
        return np.append(mean[-1] - w @ mean[:-1], w)

    def error(self, w: np.ndarray) -> float:
        """Mean squared error of an intercept and weights over these rows."""
        v = np.append(-w, 1.0)
        return float(v @ self.sums @ v / self.sums[0, 0])


def descend(a: np.ndarray, c: np.ndarray, reg: float, rounds: int = 20_000, tol: float = 1e-11) -> np.ndarray:
    """The least of b'ab / 2 - c'b + reg * |b| by coordinate descent."""
    b = np.zeros(len(c))
    for _ in range(rounds):
        most = 0.0
        for j in range(len(c)):
            new = soft_threshold(c[j] - a[j] @ b + a[j, j] * b[j], reg) / a[j, j]
            most, b[j] = max(most, abs(new - b[j])), new
        if most < tol:
            break
    return b


def moments(dev: DataFrame, features: list[str], fold: str | None = None) -> dict[int, Moments]:
    """Moments of the rows of each ``fold`` (all under 0 without one), summed up within tasks."""
    size, columns = len(features) + 2, [F.col(c).cast("double").alias(c) for c in [*features, "target"]]
    rows = filled(dev, features).select((F.col(fold) if fold else F.lit(0)).cast("int").alias("_fold"), *columns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for b in batches:
            at = b.column(0).to_numpy(zero_copy_only=False)
            z = np.column_stack([np.ones(b.num_rows), *[x.to_numpy(zero_copy_only=False) for x in b.columns[1:]]])
            for k in np.unique(at):
                own = z[at == k]
                sums[int(k)] = sums.get(int(k), 0) + own.T @ own
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array([x.ravel().tolist() for x in sums.values()], pa.list_(pa.float64()))], names=["fold", "sums"])

    out: dict[int, Moments] = {}
    for r in rows.mapInArrow(run, "fold int, sums array<double>").collect():  # a row for each task and fold
        part = np.array(r["sums"]).reshape(size, size)
        out[r["fold"]] = Moments(features, out[r["fold"]].sums + part if r["fold"] in out else part)
    return out


def _whole(parts: dict[int, Moments]) -> Moments:
    return Moments(next(iter(parts.values())).features, sum(m.sums for _, m in sorted(parts.items())))


def _named(m: Moments, reg: float) -> dict[str, float]:
    w = m.weights(reg)
    return dict(zip(m.features, map(float, w[1:]))) | {"": float(w[0])}


def fit_l1(dev: DataFrame, features: list[str], reg: float = 0.001) -> dict[str, float]:
    """Weights by feature, and the intercept under ''."""
    return _named(_whole(moments(dev, features)), reg)


def cross_validate(dev: DataFrame, features: list[str], regs: tuple[float, ...] = (0.0, 0.001, 0.01, 0.1), folds: int = 10) -> list[tuple[float, float]]:
    """(penalty, mean squared error over folds), in the order given; ``dev`` has a column fold (0 to ``folds`` - 1).

    One pass adds up each fold's moments; a fold's model takes those of all others, its error those of the fold.
    """
    parts = moments(dev, features, "fold")
    if not set(parts) <= set(range(folds)):
        raise ValueError(f"folds beyond 0 to {folds - 1}: {sorted(parts)}")
    whole = _whole(parts)
    return [(reg, float(np.mean([m.error((whole - m).weights(reg)) for _, m in sorted(parts.items())]))) for reg in regs]


def _relevant(m: Moments, reg: float, tol: float) -> list[str]:
    size = np.abs(m.weights(reg)[1:]) * m.spread()
    return [c for c, x in zip(m.features, size) if x > tol * size.max()] or m.features


def relevant(dev: DataFrame, features: list[str], reg: float, tol: float = 0.02) -> list[str]:
    """Features whose standardised weight is more than ``tol`` of the largest."""
    return _relevant(_whole(moments(dev, features)), reg, tol)


def refit_subset(dev: DataFrame, features: list[str], reg: float, tol: float = 0.02) -> dict[str, float]:
    m = _whole(moments(dev, features))
    return _named(m.only(_relevant(m, reg, tol)), reg)


def predict(df: DataFrame, weights: dict[str, float], out: str = "reg_score") -> DataFrame:
    """A plain weighted sum, inside generated code."""
    used = [c for c in weights if c]
    total: Column = F.lit(weights[""])
    for c in used:
        total = total + F.lit(weights[c]) * F.col(c)
    return filled(df, used).withColumn(out, total)


def soft_threshold(w: np.ndarray, penalty: float) -> np.ndarray:
    """What an L1 penalty makes of least-squares weights over an orthonormal design."""
    return np.sign(w) * np.maximum(np.abs(w) - penalty, 0)
