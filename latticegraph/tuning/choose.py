"""How many slices, strips and dices: by hand, by a memory estimate, or by a fitted and minimised runtime surface."""

from __future__ import annotations

import itertools
import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of state per vertex, and fill-in growth, by application.
PROFILES = {"rank": 8, "components": 8, "paths": 8, "label": 16, "factor": 64, "product": 16}
ORDER = 3


@dataclass(frozen=True)
class Cuts:
    p: int = 1
    q: int = 1
    r: int = 0

    def __post_init__(self):
        if min(self.p, self.q) < 1 or self.r < 0:
            raise ValueError("p and q count from 1, r from 0")

    @property
    def product(self) -> int:
        """Blocks; r = 0 stands for no dice level and counts as 1."""
        return self.p * self.q * max(self.r, 1)


def estimate_cuts(n_vertices: int, n_edges: int, distinct_weights: int, mem: int, cores: int, app: str = "rank", edge_bytes: int = 24, fraction: float = 0.6, history: Sequence[tuple[str, int, Cuts]] = ()) -> Cuts:
    """The least cuts with which the blocks of all cores, their partial results and the state fit into ``fraction`` of memory.

    A run of the same application on a graph within a factor of two of this one wins.
    """
    near = [(abs(np.log(e / n_edges)), c) for a, e, c in history if a == app and n_edges / 2 <= e <= 2 * n_edges]
    if near:
        return min(near, key=lambda x: x[0])[1]
    state = PROFILES[app]
    p = int(max(1, min(16, np.ceil(np.sqrt(distinct_weights) / 2))))
    room = fraction * mem
    need = lambda q, r: cores * (n_edges * edge_bytes / (p * q * max(r, 1)) + n_vertices / q * state * min(cores, q) / cores + n_vertices * state / max(r, 1))
    q, r = 1, 0
    while need(q, r) > room and q < 1 << 16:
        q *= 2
        if q >= 4 * cores and need(q, r) > room:
            r = max(1, r) * 2
    return Cuts(p, q, r)


def monomials(k: int, order: int = ORDER, lower: bool = False) -> list[tuple[int, ...]]:
    """Exponents of all products of powers 1..order of k variables (from 0 with ``lower``)."""
    return [e for e in itertools.product(range(0 if lower else 1, order + 1), repeat=k) if any(e)]


class Surface:
    """A polynomial runtime surface, fitted by least squares of minimal norm on variables scaled to their largest value."""

    def __init__(self, order: int = ORDER, lower: bool = False):
        self.order, self.lower = order, lower

    def fit(self, points: np.ndarray, seconds: np.ndarray) -> Surface:
        points = np.maximum(np.asarray(points, float), 1.0)
        self.scale = points.max(0)
        self.low, self.high = points.min(0), points.max(0)
        self.exponents = monomials(points.shape[1], self.order, self.lower)
        design = self._design(points)
        found = np.linalg.lstsq(design, np.asarray(seconds, float), rcond=None)[0]
        self.intercept, self.coefficients = found[0], found[1:]
        gap = seconds - design @ found
        spread = np.sum((seconds - np.mean(seconds)) ** 2)
        self.r2 = float(1 - np.sum(gap**2) / spread) if spread > 0 else 1.0
        self.rmse = float(np.sqrt(np.mean(gap**2)))
        return self

    def _design(self, points: np.ndarray) -> np.ndarray:
        x = points / self.scale
        return np.column_stack([np.ones(len(x)), *[np.prod(x ** np.array(e), axis=1) for e in self.exponents]])

    def predict(self, points) -> np.ndarray:
        points = np.maximum(np.atleast_2d(np.asarray(points, float)), 1.0)
        return self._design(points) @ np.concatenate([[self.intercept], self.coefficients])


def minimise(surface: Surface, starts: int = 8, iters: int = 60, tol: float = 1e-9) -> tuple[tuple[int, ...], list[float]]:
    """Whole-number minimum inside the sampled box, and the falling objective of the best start.

    In log variables, terms with positive coefficients are convex and the others
    concave. Each round the concave ones are replaced by their tangent, which lies
    above them, and the convex bound is lowered by damped Newton steps in the box.
    """
    e = np.array(surface.exponents, float)
    c = surface.coefficients
    lo, hi = np.log(surface.low / surface.scale), np.log(surface.high / surface.scale)
    value = lambda x: float(surface.intercept + c @ np.exp(e @ x))
    rng = np.random.default_rng(4)
    best: tuple[float, np.ndarray, list[float]] | None = None
    for s in range(starts):
        x = (lo + hi) / 2 if s == 0 else lo + (hi - lo) * rng.random(len(lo))
        trace = [value(x)]
        for _ in range(iters):
            pos, neg = c > 0, c < 0
            slope = (c[neg] * np.exp(e[neg] @ x)) @ e[neg] if neg.any() else np.zeros(len(x))
            bound = lambda y, x=x, slope=slope, pos=pos: float(c[pos] @ np.exp(e[pos] @ y) + slope @ (y - x))
            y = x
            for _ in range(20):
                w = c[pos] * np.exp(e[pos] @ y)
                g = w @ e[pos] + slope
                h = (e[pos] * w[:, None]).T @ e[pos] + 1e-9 * np.eye(len(x))
                free = ~(((y <= lo) & (g > 0)) | ((y >= hi) & (g < 0)))
                if not free.any():
                    break
                d = np.zeros(len(x))
                d[free] = -np.linalg.solve(h[np.ix_(free, free)], g[free])
                t, now = 1.0, bound(y)
                while t > 1e-8 and bound(np.clip(y + t * d, lo, hi)) > now:
                    t /= 2
                new = np.clip(y + t * d, lo, hi) if t > 1e-8 else y
                if np.abs(new - y).max() < tol:
                    break
                y = new
            if value(y) > trace[-1] - tol:
                break
            x = y
            trace.append(value(x))
        if best is None or trace[-1] < best[0]:
            best = (trace[-1], x, trace)
    real = np.exp(best[1]) * surface.scale
    near = [sorted({int(np.clip(v, a, b)) for v in (np.floor(u) - 1, np.floor(u), np.ceil(u), np.ceil(u) + 1)}) for u, a, b in zip(real, np.ceil(surface.low), np.floor(surface.high), strict=True)]
    grid = np.array(list(itertools.product(*near)))
    return tuple(int(v) for v in grid[int(surface.predict(grid).argmin())]), best[2]


def sweep(run: Callable[[Cuts], float], unit: str, values: Sequence[int], fixed: int = 5) -> list[tuple[int, int, int, float]]:
    """Seconds with one of p, q, r varied and the others at ``fixed``."""
    rows = []
    for v in values:
        cuts = Cuts(**({k: fixed for k in "pqr"} | {unit: v}))
        rows.append((cuts.p, cuts.q, cuts.r, run(cuts)))
    return rows


def learn_cuts(rows: Sequence[tuple[int, int, int, float]]) -> tuple[Cuts, Surface, float]:
    """The learned mode: cuts, the surface, and the seconds the prediction took."""
    began = time.time()
    data = np.array(rows, float)
    surface = Surface().fit(data[:, :3], data[:, 3])
    best, _ = minimise(surface)
    return Cuts(*best), surface, time.time() - began


RUN = "app string, graph string, machine string, p int, q int, r int, seconds double"
#: A cubic surface of three variables has 28 coefficients; fewer recorded runs than this leave it undetermined.
LEAST_RUNS = 29


def machine_of(spark: SparkSession) -> str:
    """Cores and executor memory."""
    sc = spark.sparkContext
    return f"{sc.defaultParallelism}x{sc.getConf().get('spark.executor.memory', sc.getConf().get('spark.driver.memory', '1g'))}"


def memory_of(spark: SparkSession) -> int:
    """Bytes of memory of all executors; of the driver in local mode."""
    sc = spark.sparkContext
    text = sc.getConf().get("spark.executor.memory", sc.getConf().get("spark.driver.memory", "1g")).lower()
    unit = {"k": 1 << 10, "m": 1 << 20, "g": 1 << 30, "t": 1 << 40}
    each = int(float(text.rstrip("kmgtb")) * unit.get(text.rstrip("b")[-1:], 1))
    return each * int(sc.getConf().get("spark.executor.instances", "1"))


def record_runs(spark: SparkSession, path: str, app: str, graph: str, rows: Sequence[tuple[int, int, int, float]]) -> None:
    """Adds (p, q, r, seconds) of this machine to the runs below ``path``."""
    machine = machine_of(spark)
    spark.createDataFrame([(app, graph, machine, int(p), int(q), int(r), float(s)) for p, q, r, s in rows], RUN).coalesce(1).write.mode("append").parquet(path)


def recorded(spark: SparkSession, path: str, app: str, graph: str, machine: str | None = None) -> list[tuple[int, int, int, float]]:
    """The runs of one application on one graph and machine (this one, if none is named)."""
    found = spark.read.schema(RUN).parquet(path).where((F.col("app") == app) & (F.col("graph") == graph) & (F.col("machine") == (machine or machine_of(spark))))
    return [tuple(r) for r in found.select("p", "q", "r", "seconds").orderBy("p", "q", "r", "seconds").collect()]


def chosen(cube, mode: str, app: str = "rank", runs: str | None = None, graph: str = "") -> Cuts:
    """The cut counts of the "estimate" or the "learned" mode."""
    spark = cube.edges.sparkSession
    if mode == "estimate":
        n, w = cube.edges.agg(F.count("*"), F.approx_count_distinct("weight")).first()
        return estimate_cuts(cube.vertices.count(), max(n, 1), w, memory_of(spark), spark.sparkContext.defaultParallelism, app)
    if mode != "learned" or not runs:
        raise ValueError("mode is user, estimate, or learned with a folder of runs")
    rows = recorded(spark, runs, app, graph)
    if len(rows) < LEAST_RUNS:
        raise ValueError(f"{len(rows)} runs of {app} on {graph} with {machine_of(spark)}; at least {LEAST_RUNS} are needed")
    return learn_cuts(rows)[0]


def flat_interval(curve: Sequence[tuple[float, float]], eps: float) -> tuple[float, float]:
    """The run of unit values around the best whose cost stays within 1 + eps of it."""
    curve = sorted(curve)
    k = min(range(len(curve)), key=lambda n: curve[n][1])
    most = curve[k][1] * (1 + eps)
    a = b = k
    while a and curve[a - 1][1] <= most:
        a -= 1
    while b + 1 < len(curve) and curve[b + 1][1] <= most:
        b += 1
    return curve[a][0], curve[b][0]


def prediction_report(spark: SparkSession, rows: Sequence[tuple[int, int, int, float]]) -> DataFrame:
    """Real and predicted seconds of every sample, each predicted from the others."""
    return spark.createDataFrame(_left_out(rows), "p int, q int, r int, real_s double, predicted_s double")


def prediction_quality(rows: Sequence[tuple[int, int, int, float]]) -> tuple[int, float, float, float]:
    """Samples, mean absolute error in percent and R2 of samples predicted from the others, and seconds to fit and minimise."""
    out = np.array(_left_out(rows), float)
    real, guess = out[:, 3], out[:, 4]
    spread = float(((real - real.mean()) ** 2).sum())
    return len(out), float(100 * np.mean(np.abs(guess - real) / real)), 1 - float(((guess - real) ** 2).sum()) / max(spread, 1e-12), learn_cuts(rows)[2]


def _left_out(rows: Sequence[tuple[int, int, int, float]]) -> list[tuple[int, int, int, float, float]]:
    data = np.array(rows, float)
    out = []
    for k in range(len(data)):
        rest = np.delete(data, k, 0)
        guess = float(Surface().fit(rest[:, :3], rest[:, 3]).predict(data[k : k + 1, :3])[0])
        out.append((int(data[k, 0]), int(data[k, 1]), int(data[k, 2]), float(data[k, 3]), guess))
    return out
