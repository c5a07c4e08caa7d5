"""Cuts along the weight or label axis: each adds ``slice_id``."""

from __future__ import annotations

import math
from collections.abc import Mapping, Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from latticegraph.session import reliable

HISTOGRAM_BINS = 2048
#: Cuts that are compared one by one.
SHORT = 48


def _placed(df: DataFrame, column: str) -> tuple[DataFrame, list[tuple[int, int]]]:
    """(v, n, part): the column's values with their counts in ranges, and the rows of each range; made once for a frame."""
    held = df.__dict__.setdefault("_placed_values", {})
    if column not in held:
        value = F.col(column)
        counts = reliable(df.where(value.isNotNull()).groupBy(value.alias("v")).agg(F.count("*").alias("n")))
        placed = reliable(counts.repartitionByRange("v").select("v", "n", F.spark_partition_id().alias("part")))
        held[column] = placed, sorted((r["part"], r["n"]) for r in placed.groupBy("part").agg(F.sum("n").alias("n")).collect())
    return held[column]


def boundaries(df: DataFrame, column: str, parts: int) -> list:
    """Inner boundaries of ``parts`` runs of about equal counts; equal values stay together: the exact discrete quantiles.

    Values are counted, a range sort splits the distinct ones, and only the partitions
    that hold a boundary are numbered. ``parts`` scalars and a row per partition reach the driver.
    """
    if parts <= 1:
        return []
    placed, sizes = _placed(df, column)
    total = sum(n for _, n in sizes)
    ranks = sorted({max(1, math.ceil(k / parts * total)) for k in range(1, parts)}) if total else []
    wanted, base = [], 0
    for part, n in sizes:
        wanted += [(part, r - base) for r in ranks if base < r <= base + n]
        base += n
    if not wanted:
        return []
    asked = df.sparkSession.createDataFrame(wanted, "part int, rank long")
    running = placed.join(F.broadcast(asked.select("part").distinct()), "part", "left_semi").withColumn("upto", F.sum("n").over(Window.partitionBy("part").orderBy("v")))
    found = running.join(F.broadcast(asked), "part").where((F.col("upto") >= F.col("rank")) & (F.col("upto") - F.col("n") < F.col("rank")))
    return sorted({r["v"] for r in found.select("v").collect()})


def above(value: Column, cuts: Sequence) -> Column:
    """How many cuts lie below the value: its part, runs closed at their upper end. Many cuts are searched by halving, so the expression stays short."""
    if len(cuts) > SHORT:
        held, n = F.lit(list(cuts)), len(cuts)
        steps = F.lit([1 << k for k in range(n.bit_length() - 1, -1, -1)])
        halve = lambda at, s: F.when((at + s <= n) & (F.element_at(held, F.least(at + s, F.lit(n))) < value), at + s).otherwise(at)
        return F.when(value.isNotNull(), F.aggregate(steps, F.lit(0), halve))
    out = F.lit(0)
    for c in cuts:
        out = out + (value > F.lit(c)).cast("int")
    return out


def slice_by_width(edges: DataFrame, p: int, lo: float = 0.0, hi: float = 1.0, atoms: Sequence[float] = (1.0,), column: str = "prob") -> DataFrame:
    """p right-closed intervals of equal width, and a slice of its own for each atom."""
    x = F.col(column)
    place = F.least(F.greatest(F.ceil((x - lo) / ((hi - lo) / p) - 1e-9) - 1, F.lit(0)), F.lit(p - 1)).cast("int")
    for k, a in enumerate(atoms):
        place = F.when(x == F.lit(float(a)), F.lit(p + k)).otherwise(place)
    return edges.withColumn("slice_id", place)


def slice_by_quantile(edges: DataFrame, p: int, column: str = "weight") -> DataFrame:
    return edges.withColumn("slice_id", above(F.col(column), boundaries(edges, column, p)))


def natural_breaks(centres: np.ndarray, counts: np.ndarray, p: int) -> list[int]:
    """First bins of the p classes of least within-class variance (dynamic programme over bins)."""
    n = len(centres)
    p = min(p, n)
    w, s, q = (np.concatenate([[0.0], np.cumsum(v)]) for v in (counts, counts * centres, counts * centres**2))
    cost = lambda i, j: q[j] - q[i] - (s[j] - s[i]) ** 2 / np.maximum(w[j] - w[i], 1e-300)
    best = cost(np.zeros(n + 1, int), np.arange(n + 1))
    back = np.zeros((p, n + 1), int)
    for k in range(1, p):
        new = np.full(n + 1, np.inf)
        for j in range(k + 1, n + 1):
            i = np.arange(k, j)
            c = best[i] + cost(i, np.full(len(i), j))
            at = int(c.argmin())
            new[j], back[k, j] = c[at], i[at]
        best = new
    cuts, j = [], n
    for k in range(p - 1, 0, -1):
        j = int(back[k, j])
        cuts.append(j)
    return sorted(cuts)


def slice_by_breaks(edges: DataFrame, p: int, column: str = "weight") -> DataFrame:
    """Similar weights together: natural breaks over a histogram of at most HISTOGRAM_BINS bins."""
    lo, hi = edges.agg(F.min(column), F.max(column)).first()
    if lo is None or lo == hi or p <= 1:
        return edges.withColumn("slice_id", F.lit(0))
    width = (hi - lo) / HISTOGRAM_BINS
    bin_of = F.least(F.floor((F.col(column) - lo) / width), F.lit(HISTOGRAM_BINS - 1))
    rows = sorted(edges.groupBy(bin_of.alias("b")).agg(F.count("*").alias("n"), F.avg(column).alias("c"), F.max(column).alias("top")).collect(), key=lambda r: r.b)
    cuts = natural_breaks(np.array([r.c for r in rows]), np.array([float(r.n) for r in rows]), p)
    return edges.withColumn("slice_id", above(F.col(column), [rows[k - 1].top for k in cuts]))


def slice_by_label(edges: DataFrame, p: int, mapping: Mapping[str, int] | None = None) -> DataFrame:
    """Parallel edges by meaning: an explicit map, or a hash; edges without label get a bucket of their own, p."""
    if mapping is not None:
        table = F.create_map(*[F.lit(v) for kv in mapping.items() for v in kv])
        place = F.coalesce(F.element_at(table, F.col("label")), F.lit(p))
    else:
        place = F.when(F.col("label").isNull(), F.lit(p)).otherwise(F.pmod(F.xxhash64("label"), F.lit(p)).cast("int"))
    return edges.withColumn("slice_id", place.cast("int"))


def select_slices(edges: DataFrame, labels: Sequence[str] | None = None, weights: tuple[float, float] | None = None) -> DataFrame:
    """The part an application needs: chosen labels, or a weight range (left-open, right-closed)."""
    if labels is not None:
        edges = edges.where(F.col("label").isin(list(labels)))
    if weights is not None:
        edges = edges.where((F.col("weight") > weights[0]) & (F.col("weight") <= weights[1]))
    return edges
