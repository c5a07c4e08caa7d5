"""Sparse linear algebra on coordinate rows (i, j, v): products with vectors and matrices, powers, diffusion kernels."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticegraph.session import bucketed, reliable


def matrix_of(edges: DataFrame, value: str = "weight") -> DataFrame:
    return edges.groupBy(F.col("src").alias("i"), F.col("dst").alias("j")).agg(F.sum(value).alias("v"))


def spmv(matrix: DataFrame, x: DataFrame, times: int = 1, transpose: bool = False) -> DataFrame:
    """(id, y) of A x, or of A applied ``times`` times; x is (id, x); rows without entries are left out."""
    row, col = ("j", "i") if transpose else ("i", "j")
    out = x.select("id", "x")
    for k in range(times):
        out = matrix.join(out.withColumnRenamed("id", col), col).groupBy(F.col(row).alias("id")).agg(F.sum(F.col("v") * F.col("x")).alias("x"))
        if (k + 1) % 5 == 0 and k + 1 < times:
            out = reliable(out)
    return out.withColumnRenamed("x", "y")


def matmul(a: DataFrame, b: DataFrame, drop: float = 0.0) -> DataFrame:
    """A B by a join on the inner index and a sum; entries of magnitude at most ``drop`` are left out."""
    right = b.select(F.col("i").alias("k"), F.col("j").alias("jj"), F.col("v").alias("w"))
    out = a.withColumnRenamed("j", "k").join(right, "k").groupBy("i", F.col("jj").alias("j")).agg(F.sum(F.col("v") * F.col("w")).alias("v"))
    return out.where(F.abs("v") > drop) if drop else out


def matmul_blocked(a: DataFrame, b: DataFrame, block: int) -> DataFrame:
    """A B over dense tiles of ``block`` by ``block``: tiles meet by a join, and numpy multiplies one pair at a time."""

    def tiles(m: DataFrame, names: tuple[str, str]) -> DataFrame:
        cell = F.struct((F.col("i") % block).cast("int").alias("r"), (F.col("j") % block).cast("int").alias("c"), F.col("v").cast("double").alias("v"))
        return m.groupBy(F.floor(F.col("i") / block).alias(names[0]), F.floor(F.col("j") / block).alias(names[1])).agg(F.collect_list(cell).alias("cells"))

    pairs = tiles(a, ("bi", "bk")).withColumnRenamed("cells", "x").join(tiles(b, ("bk", "bj")).withColumnRenamed("cells", "y"), "bk")

    def dense(cells) -> np.ndarray:
        out = np.zeros((block, block))
        for c in cells:
            out[c["r"], c["c"]] += c["v"]
        return out

    def multiply(batches):
        for batch in batches:
            found = {"i": [], "j": [], "v": []}
            for bi, bj, x, y in zip(batch["bi"], batch["bj"], batch["x"], batch["y"], strict=True):
                p = dense(x) @ dense(y)
                r, c = np.nonzero(p)
                found["i"] += (r + bi * block).tolist()
                found["j"] += (c + bj * block).tolist()
                found["v"] += p[r, c].tolist()
            yield pd.DataFrame(found).astype({"i": "int64", "j": "int64", "v": "float64"})

    products = pairs.select("bi", "bj", "x", "y").mapInPandas(multiply, "i long, j long, v double")
    return products.groupBy("i", "j").agg(F.sum("v").alias("v"))


def matpow(a: DataFrame, k: int, drop: float = 0.0) -> DataFrame:
    """A to the k-th, by squaring; every product is kept in reliable storage."""
    out, square = None, a
    while k:
        if k & 1:
            out = square if out is None else reliable(matmul(out, square, drop))
        k >>= 1
        if k:
            square = reliable(matmul(square, square, drop))
    return out


def laplacian(edges: DataFrame, normalise: bool = False) -> DataFrame:
    """The generator A - D of an undirected graph given in both directions, without loops."""
    plain = matrix_of(edges.where("src <> dst"))
    degree = plain.groupBy("i").agg(F.sum("v").alias("d"))
    if normalise:
        scaled = plain.join(degree, "i").join(degree.toDF("j", "e"), "j").select("i", "j", (F.col("v") / F.sqrt(F.col("d") * F.col("e"))).alias("v"))
        return scaled.union(degree.select("i", F.col("i").alias("j"), F.lit(-1.0)))
    return plain.union(degree.select("i", F.col("i").alias("j"), -F.col("d")))


def _identity(h: DataFrame) -> DataFrame:
    return h.select("i").distinct().select("i", F.col("i").alias("j"), F.lit(1.0).alias("v"))


def diffusion_kernel(h: DataFrame, beta: float, terms: int = 20, drop: float = 0.0, squarings: int = 0) -> DataFrame:
    """exp(beta H) as a series of powers of H; with ``squarings`` s, of beta / 2^s, squared s times."""
    h = reliable(h)
    scale = beta / 2**squarings
    term = _identity(h)
    total = term
    for k in range(1, terms + 1):
        term = reliable(matmul(term, h.withColumn("v", F.col("v") * (scale / k)), drop))
        total = total.union(term)
    out = total.groupBy("i", "j").agg(F.sum("v").alias("v"))
    for _ in range(squarings):
        out = reliable(out)
        out = matmul(out, out, drop)
    return out


def diffusion_apply(h: DataFrame, x: DataFrame, beta: float, terms: int = 20) -> DataFrame:
    """(id, y) of exp(beta H) x without forming the kernel.

    H is laid out by its columns once, and every term is kept, so that each term reads H
    once and moves no more than vectors and partial sums.
    """
    parts = int(h.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    h = bucketed(h.select("i", "j", "v").repartition(parts, "j"), "j", parts, ["j"])
    term = reliable(x.select("id", "x"))
    total = term
    for k in range(1, terms + 1):
        term = reliable(spmv(h.withColumn("v", F.col("v") * (beta / k)), term).withColumnRenamed("y", "x"))
        total = total.union(term)
    return total.groupBy("id").agg(F.sum("x").alias("y"))
