"""The running-time model: seconds = P(n, density) ** (n * (density**2 + b * density + c)), P a polynomial of degree k in both variables.

n is counted in hundreds of vertices inside P and in the exponent, which only rescales the parameters.  The model is fitted on the driver to
some hundred measured runs, and evaluated as an arithmetic column inside the JVM.
"""

from __future__ import annotations

import json
import time
from dataclasses import asdict, dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import kernel

UNIT = 100.0
LEAST_SECONDS = 1e-6
SMALLEST = 1e-3  # floor of P
DOMAIN = (100, 1000)
#: Beyond the densities that were fitted at an order, a prediction grows by this power of e for a density higher by one.
BEYOND = 30.0


@dataclass
class TimeModel:
    k: int
    a: list[list[float]]
    b: float
    c: float
    machine_factor: float = 1.0
    chi2: float = 0.0
    dof: int = 0
    unit: float = UNIT
    domain: tuple[int, int] = field(default=DOMAIN)
    frontier: list[tuple[int, float]] = field(default_factory=list)  # (n, highest density that was fitted), n rising

    def predict(self, n, density) -> np.ndarray:
        n, d = np.asarray(n, float), np.asarray(density, float)
        known = np.minimum(d, np.interp(n, *zip(*self.frontier))) if self.frontier else d
        beyond = np.exp(np.minimum(BEYOND * (d - known), 60))
        n, d = n / self.unit, known
        p = sum(n**i * sum(self.a[i][j] * d**j for j in range(self.k + 1)) for i in range(self.k + 1))
        power = n * (d * d + self.b * d + self.c)
        return np.maximum(np.exp(np.clip(np.log(np.maximum(p, SMALLEST)) * power, -60, 60)) * beyond * self.machine_factor, LEAST_SECONDS)

    def predict_col(self, n: Column, density: Column) -> Column:
        """The same as an expression of built-in functions."""
        n, density = n.cast("double"), density.cast("double")
        d = F.least(density, self._frontier_col(n)) if self.frontier else density
        beyond = F.exp(F.least(BEYOND * (density - d), F.lit(60.0)))
        n = n / F.lit(self.unit)
        p = F.lit(0.0)
        for i in range(self.k, -1, -1):
            inner = F.lit(0.0)
            for j in range(self.k, -1, -1):
                inner = inner * d + F.lit(float(self.a[i][j]))
            p = p * n + inner
        power = n * (d * d + F.lit(self.b) * d + F.lit(self.c))
        exponent = F.greatest(F.least(F.log(F.greatest(p, F.lit(SMALLEST))) * power, F.lit(60.0)), F.lit(-60.0))
        return F.greatest(F.exp(exponent) * beyond * F.lit(self.machine_factor), F.lit(LEAST_SECONDS))

    def _frontier_col(self, n: Column) -> Column:
        points = [(float(x), float(y)) for x, y in self.frontier]
        out = F.lit(points[-1][1])
        for (x, y), (low, below) in zip(points[:0:-1], points[-2::-1]):
            out = F.when(n < x, F.lit(below) + (n - F.lit(low)) * F.lit((y - below) / (x - low))).otherwise(out)
        return F.when(n < points[0][0], F.lit(points[0][1])).otherwise(out)

    def extrapolates(self, n: Column) -> Column:
        return ~n.between(*self.domain)

    def calibrated(self, factor: float) -> TimeModel:
        return TimeModel(**{**asdict(self), "machine_factor": factor})

    def to_json(self) -> str:
        return json.dumps(asdict(self))

    @classmethod
    def from_json(cls, text: str) -> TimeModel:
        return cls(**json.loads(text))


def _terms(n: np.ndarray, d: np.ndarray, k: int) -> np.ndarray:
    return np.stack([n**i * d**j for i in range(k + 1) for j in range(k + 1)], axis=1)


def fit_time_model(n, density, seconds, k: int = 4, sigma: float = 0.2, ridge: float = 1e-6) -> TimeModel:
    """Least squares in log seconds.  For fixed (b, c) the model's logarithm over the exponent is log P; a linear fit of P starts Gauss-Newton,
    and (b, c) come from a grid that is refined around its best point.  sigma: relative error of a measured time, for chi-squared."""
    n, d, y = np.asarray(n, float) / UNIT, np.asarray(density, float), np.log(np.maximum(np.asarray(seconds, float), LEAST_SECONDS))
    x = _terms(n, d, k)

    def solve(b: float, c: float):
        power = n * (d * d + b * d + c)
        if (power <= 1e-3).any():
            return np.inf, None
        target = np.exp(np.clip(y / power, -30, 30))
        weight = power / target  # first-order effect of P on log seconds
        a = np.linalg.lstsq(np.vstack([x * weight[:, None], np.sqrt(ridge) * np.eye(x.shape[1])]), np.append(target * weight, np.zeros(x.shape[1])), rcond=None)[0]
        cost = np.inf
        for _ in range(12):
            p = np.maximum(x @ a, SMALLEST)
            left = y - power * np.log(p)
            now = float((left**2).sum())
            if now >= cost * (1 - 1e-6):
                break
            cost, best = now, a
            jacobian = x * (power / p)[:, None]
            a = a + np.linalg.lstsq(np.vstack([jacobian, np.sqrt(ridge) * np.eye(x.shape[1])]), np.append(left, np.zeros(x.shape[1])), rcond=None)[0]
        return (cost, best) if np.isfinite(cost) else (np.inf, None)

    center, span, best = (0.0, 1.0), (2.0, 1.0), (np.inf, None, 0.0, 1.0)
    for _ in range(4):
        for b in np.linspace(center[0] - span[0], center[0] + span[0], 7):
            for c in np.linspace(max(0.02, center[1] - span[1]), center[1] + span[1], 7):
                cost, a = solve(b, c)
                if cost < best[0]:
                    best = (cost, a, float(b), float(c))
        center, span = best[2:], (span[0] / 3, span[1] / 3)
    cost, a, b, c = best
    if a is None:
        raise ValueError("too few or too uniform runs to fit")
    return TimeModel(k, a.reshape(k + 1, k + 1).tolist(), b, c, 1.0, cost / sigma**2, len(y) - (k + 1) ** 2 - 2)


def select_degree(n, density, seconds, degrees=(1, 2, 3, 4, 5)) -> list[tuple[int, float, int]]:
    """(k, chi2, dof) for every degree that the data can carry."""
    out = []
    for k in degrees:
        if len(n) > (k + 1) ** 2 + 2:
            m = fit_time_model(n, density, seconds, k)
            out.append((k, m.chi2, m.dof))
    return out


def random_adjacency(n: int, density: float, seed: int) -> list[int]:
    upper = np.triu(np.random.default_rng([seed, n, int(density * 1e6)]).random((n, n)) < density, 1)
    packed = np.packbits(upper | upper.T, axis=1, bitorder="little")
    return [int.from_bytes(row.tobytes(), "little") for row in packed]


def training_sweep(spark: SparkSession, sizes, densities, seeds=(0,), max_nodes: int = 400_000) -> DataFrame:
    """(n, density, seed, seconds, nodes, split, censored): one random graph per row, generated and solved in its task.

    split is 'train' for sizes that are multiples of 100, else 'test'.  A run stopped by the budget is censored: its seconds and nodes are
    what was spent, so less than a proof takes.
    """
    grid = [(int(n), float(d), int(s)) for n in sizes for d in densities for s in seeds]
    frame = spark.createDataFrame(grid, "n int, density double, seed int").repartition(max(1, min(len(grid), 4 * spark.sparkContext.defaultParallelism)))

    def work(batches):
        import pandas as pd

        for b in batches:
            rows = []
            for n, d, s in zip(b["n"], b["density"], b["seed"]):
                adj = random_adjacency(int(n), float(d), int(s))
                found = kernel.colour_bound_search(adj, (1 << int(n)) - 1, budget=max_nodes)
                rows.append((n, d, s, found.seconds, found.nodes, "train" if n % 100 == 0 else "test", not found.proved))
            yield pd.DataFrame(rows, columns=["n", "density", "seed", "seconds", "nodes", "split", "censored"])

    return frame.mapInPandas(work, "n int, density double, seed int, seconds double, nodes long, split string, censored boolean")


def evaluate_model(model: TimeModel, runs: DataFrame) -> DataFrame:
    """Predicted against observed seconds, and the error of the logarithm; null for censored runs, whose obs_sec is a lower bound."""
    predicted = model.predict_col(F.col("n"), F.col("density"))
    error = F.log(predicted) - F.log(F.greatest("seconds", F.lit(LEAST_SECONDS)))
    return runs.select("n", "density", "seed", "split", "censored", F.col("seconds").alias("obs_sec"), predicted.alias("pred_sec"), F.when(~F.col("censored"), error).alias("log_err"))


def error_report(model: TimeModel, runs: DataFrame) -> DataFrame:
    """Per split: the errors over proved runs, beside the number of censored ones and of those predicted below the time they had spent."""
    return evaluate_model(model, runs).groupBy("split").agg(
        F.count_if(~F.col("censored")).alias("runs"), F.count_if("censored").alias("censored"), F.count_if(F.col("censored") & (F.col("pred_sec") < F.col("obs_sec"))).alias("censored_too_low"),
        F.sqrt(F.avg(F.col("log_err") ** 2)).alias("rms_log_err"), F.max(F.abs("log_err")).alias("max_log_err"))


def calibrate(model: TimeModel, n: int = 200, density: float = 0.5, seed: int = 1) -> float:
    """Measured over predicted seconds of one random graph on this machine."""
    adj = random_adjacency(n, density, seed)
    began = time.perf_counter()
    kernel.colour_bound_search(adj, (1 << n) - 1)
    return (time.perf_counter() - began) / float(TimeModel(**{**asdict(model), "machine_factor": 1.0}).predict(n, density))


#: Fixed parameters for examples, tests and SQL comparison (k = 1; not a fit of any machine).
EXAMPLE_MODEL = TimeModel(1, [[1.5, 0.5], [0.25, 1.0]], 0.5, 0.25)

#: The degree-4 model fitted to 88 proved runs of random graphs of 100 to 1000 vertices by 100, densities from 0.1 by 0.05 to
#: 0.93 - 0.0003 n or to the first run beyond its budget of nodes (seconds of one core); chi-squared 46.8 over 61 degrees of freedom.
RECOMMENDED_MODEL = TimeModel(4, [
    [-0.000849989045849544, -0.6910286950702067, -3.7580636469794575, 8.79608385039425, -4.201398765847366],
    [-0.06969860510865193, 1.4543398027955352, 1.7742302595975865, -1.6875454138894168, -2.9766164276582354],
    [0.06823569363996798, -0.5394131672634008, 1.3154164126628831, -5.198483386584317, 7.405787349312351],
    [-0.010833859229116501, 0.11945527381642704, -0.6553691164605421, 2.1351899136655055, -2.540943727257338],
    [0.000547179787426081, -0.007872528383768656, 0.05175003786455712, -0.1639575933168523, 0.18805048951970285]],
    2.962962962962963, 0.7383950617283951, chi2=46.8, dof=61, frontier=[(100, 0.9), (200, 0.75), (300, 0.6), (400, 0.5), (500, 0.45), (600, 0.4), (700, 0.35), (800, 0.35), (900, 0.3), (1000, 0.3)])
