"""Shared vertex factors of all layers of a multigraph, after published formulations.

min sum_m |A_m - P L_m P'|^2 + a (|P|^2 + sum |L_m|^2): only d x d blocks reach the
driver; products with the edges are joins.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticegraph.cube import symmetrise
from latticegraph.session import reliable

DIM_MOST = 64


def _columns(d: int) -> list[str]:
    return [f"p{k}" for k in range(d)]


def start_factors(ids: DataFrame, dim: int, seed: int = 7) -> DataFrame:
    """Factors from hashes of ids: the same on every run."""
    unit = lambda k: F.pmod(F.xxhash64("id", F.lit(seed), F.lit(k)), F.lit(1_000_003)) / 1_000_003.0
    return ids.select("id", *[(0.05 + 0.2 * unit(k)).alias(c) for k, c in enumerate(_columns(dim))])


def _spread(layers: DataFrame, p: DataFrame, dim: int) -> DataFrame:
    """(label, id, q0..) = A_m P."""
    far = p.select(F.col("id").alias("dst"), *_columns(dim))
    return layers.join(far, "dst").groupBy("label", F.col("src").alias("id")).agg(*[F.sum(F.col("weight") * F.col(c)).alias(f"q{k}") for k, c in enumerate(_columns(dim))])


def _gram(p: DataFrame, dim: int) -> np.ndarray:
    names = _columns(dim)
    row = p.agg(*[F.sum(F.col(a) * F.col(b)).alias(f"{a}{b}") for a in names for b in names]).first()
    return np.array([float(x or 0) for x in row]).reshape(dim, dim)


def _cores(q: DataFrame, p: DataFrame, dim: int) -> dict[str, np.ndarray]:
    """P' A_m P for each layer."""
    names = _columns(dim)
    rows = q.join(p, "id").groupBy("label").agg(*[F.sum(F.col(a) * F.col(f"q{k}")).alias(f"{a}_{k}") for a in names for k in range(dim)]).collect()
    return {r.label: np.array([float(x) for x in r[1:]]).reshape(dim, dim) for r in rows}


def _mixes(gram: np.ndarray, cores: dict, alpha: float) -> dict[str, np.ndarray]:
    d = len(gram)
    left = np.kron(gram, gram) + alpha * np.eye(d * d)
    return {m: np.linalg.solve(left, c.reshape(-1)).reshape(d, d) for m, c in cores.items()}


def _loss(norm: float, gram: np.ndarray, cores: dict, mixes: dict, alpha: float) -> float:
    fit = norm + sum(-2 * np.sum(mixes[m] * cores[m]) + np.trace(mixes[m] @ gram @ mixes[m].T @ gram) for m in cores)
    return float(fit + alpha * (np.trace(gram) + sum(np.sum(x * x) for x in mixes.values())))


def linked_factor(edges: DataFrame, dim: int = 3, alpha: float = 0.01, iters: int = 4, seed: int = 7) -> tuple[DataFrame, dict[str, np.ndarray], list[float]]:
    """((id, factors), {label: d x d}, loss per iteration, never rising)."""
    if dim > DIM_MOST:
        raise ValueError(f"at most {DIM_MOST} factors")
    layers = reliable(symmetrise(edges))
    ids = layers.select(F.col("src").alias("id")).distinct()
    names = _columns(dim)
    p = reliable(start_factors(ids, dim, seed))
    norm = float(layers.agg(F.sum(F.col("weight") * F.col("weight"))).first()[0] or 0.0)
    q = reliable(_spread(layers, p, dim))
    gram, cores = _gram(p, dim), _cores(q, p, dim)
    mixes = _mixes(gram, cores, alpha)
    losses = [_loss(norm, gram, cores, mixes, alpha)]
    for _ in range(iters):
        inner = sum((mixes[m] @ gram @ mixes[m].T for m in mixes), np.zeros((dim, dim))) + alpha * np.eye(dim)
        inverse = np.linalg.inv(inner)
        table = p.sparkSession.createDataFrame([(m, (mixes[m] @ inverse).reshape(-1).tolist()) for m in sorted(mixes)], "label string, t array<double>")
        full = q.join(F.broadcast(table), "label")
        target = full.groupBy("id").agg(*[F.sum(sum((F.col(f"q{a}") * F.element_at("t", a * dim + b + 1) for a in range(dim)), F.lit(0.0))).alias(f"n{b}") for b in range(dim)])
        both = reliable(p.join(target, "id"))
        step = 1.0
        while step > 1e-3:
            trial = reliable(both.select("id", *[((1 - step) * F.col(c) + step * F.col(f"n{k}")).alias(c) for k, c in enumerate(names)]))
            tq = reliable(_spread(layers, trial, dim))
            tg, tc = _gram(trial, dim), _cores(tq, trial, dim)
            tm = _mixes(tg, tc, alpha)
            loss = _loss(norm, tg, tc, tm, alpha)
            if loss <= losses[-1]:
                p, q, gram, cores, mixes = trial, tq, tg, tc, tm
                losses.append(loss)
                break
            step /= 2
        else:
            break
    return p.select("id", F.array(*names).alias("factors")), mixes, losses


def linked_cluster(edges: DataFrame, k: int, dim: int = 3, **options) -> DataFrame:
    """(id, cluster): k-means on unit rows of the shared factors."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    factors, _, _ = linked_factor(edges, dim, **options)
    size = F.sqrt(F.aggregate("factors", F.lit(1e-12), lambda a, x: a + x * x))
    rows = factors.select("id", array_to_vector(F.transform("factors", lambda x: x / size)).alias("features"))
    return KMeans(k=k, seed=11, maxIter=20).fit(rows).transform(rows).select("id", F.col("prediction").alias("cluster"))


def linked_classify(edges: DataFrame, labels: DataFrame, dim: int = 3, **options) -> DataFrame:
    """(id, label): the label whose known members' mean unit factors are nearest; ``labels`` is (id, label), classes are few."""
    factors, _, _ = linked_factor(edges, dim, **options)
    size = F.sqrt(F.aggregate("factors", F.lit(1e-12), lambda a, x: a + x * x))
    rows = reliable(factors.select("id", F.transform("factors", lambda x: x / size).alias("f")))
    means = labels.join(rows, "id").groupBy("label").agg(F.array(*[F.avg(F.col("f")[k]) for k in range(dim)]).alias("m"))
    dist = F.aggregate(F.zip_with("f", "m", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x)
    near = rows.crossJoin(F.broadcast(means)).groupBy("id").agg(F.min_by("label", F.struct(F.round(dist, 12), "label")).alias("label"))
    known = labels.groupBy("id").agg(F.min("label").alias("own"))
    return near.join(known, "id", "left").select("id", F.coalesce("own", "label").alias("label"))
