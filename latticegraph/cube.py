"""The edge set as a three-axis cube: vertices with dense ordered ids, edges with weights and transition shares."""

from __future__ import annotations

import zlib
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from latticegraph.session import compact, reliable


@dataclass(frozen=True)
class GraphCube:
    """``vertices`` (id, key, indeg, outdeg) and ``edges`` (src, dst, label, weight, prob)."""

    vertices: DataFrame
    edges: DataFrame
    directed: bool = True

    def with_edges(self, edges: DataFrame) -> GraphCube:
        return replace(self, edges=edges)


def vertex_keys(edges: DataFrame) -> DataFrame:
    """Every end of an edge, once."""
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()


def dense_ids(keys: DataFrame, column: str = "key") -> DataFrame:
    """(key, id): ids 0, 1, ... in key order.

    A range sort splits the keys; each partition numbers its own, and the running
    total of the partition sizes (one row per partition on the driver) is its base.
    """
    placed = reliable(keys.select(F.col(column).alias("key")).repartitionByRange("key").sortWithinPartitions("key").select("key", F.spark_partition_id().alias("part")))
    sizes = {r["part"]: r["n"] for r in placed.groupBy("part").agg(F.count("*").alias("n")).collect()}
    base, bases = 0, []
    for part in sorted(sizes):
        bases.append((part, base))
        base += sizes[part]
    offsets = F.broadcast(keys.sparkSession.createDataFrame(bases or [(0, 0)], "part int, base long"))
    numbered = placed.withColumn("n", F.row_number().over(Window.partitionBy("part").orderBy("key")))
    return numbered.join(offsets, "part").select("key", (F.col("base") + F.col("n") - 1).alias("id"))


def degrees(edges: DataFrame) -> DataFrame:
    """(id, indeg, outdeg); parallel edges count."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(0).alias("i"), F.lit(1).alias("o")), F.struct(F.col("dst").alias("id"), F.lit(1).alias("i"), F.lit(0).alias("o")))).alias("e")).select("e.*")
    return ends.groupBy("id").agg(F.sum("i").alias("indeg"), F.sum("o").alias("outdeg"))


def transition(edges: DataFrame, weighted: bool = True) -> DataFrame:
    """``edges`` with ``prob``: the share of each edge among its source's. Sums are joined back, so a hub is no single task."""
    share = F.col("weight") if weighted else F.lit(1.0)
    totals = edges.groupBy("src").agg(F.sum(share).alias("__total"))
    return edges.join(totals, "src").withColumn("prob", share / F.col("__total")).drop("__total")


def build_cube(edges: DataFrame, order: str = "given", directed: bool = True, weighted: bool = True) -> GraphCube:
    """A cube of keyed edges. order: "given" keeps integral keys as ids; "sorted" gives dense ids in key order."""
    if edges.where(F.col("weight") < 0).limit(1).count():
        raise ValueError("negative weights")
    if order == "sorted":
        ids = reliable(dense_ids(vertex_keys(edges), "id"))
        a, b = ids.toDF("src", "__s"), ids.toDF("dst", "__d")
        edges = reliable(edges.join(a, "src").join(b, "dst").select(F.col("__s").alias("src"), F.col("__d").alias("dst"), "label", "weight"))
    else:
        ids = None
    if not directed:
        edges = symmetrise(edges)
    shares = transition(edges, weighted)
    vertices = degrees(edges)
    vertices = vertices.join(ids, "id") if ids is not None else vertices.withColumn("key", F.col("id"))
    return GraphCube(vertices.select("id", "key", "indeg", "outdeg"), shares, directed)


def reverse(edges: DataFrame) -> DataFrame:
    return edges.withColumns({"src": F.col("dst"), "dst": F.col("src")})


def symmetrise(edges: DataFrame) -> DataFrame:
    """Each edge in both directions, loops once; parallel edges of a label are merged by sum."""
    both = edges.select("src", "dst", "label", "weight").union(edges.where("src <> dst").select("dst", "src", "label", "weight"))
    return both.groupBy("src", "dst", "label").agg(F.sum("weight").alias("weight"))


def simplify(edges: DataFrame) -> DataFrame:
    """Parallel edges of all labels merged to one, weights summed."""
    return edges.groupBy("src", "dst").agg(F.sum("weight").alias("weight"), F.count("*").alias("n_parallel"))


def without_loops(edges: DataFrame) -> DataFrame:
    return edges.where("src <> dst")


def induced(edges: DataFrame, ids: DataFrame) -> DataFrame:
    """Edges with both ends among ``ids`` (id)."""
    return edges.join(ids.toDF("src"), "src", "left_semi").join(ids.toDF("dst"), "dst", "left_semi")


def neighbours(edges: DataFrame, ids: DataFrame, hops: int = 1) -> DataFrame:
    """(start, id, hop): what is reached in at most ``hops`` steps along edges, at its least distance."""
    reached = ids.select(F.col("id").alias("start"), "id", F.lit(0).alias("hop"))
    front = reached
    for k in range(1, hops + 1):
        step = front.join(edges.select(F.col("src").alias("id"), "dst"), "id").select("start", F.col("dst").alias("id")).distinct()
        front = step.join(reached, ["start", "id"], "left_anti").withColumn("hop", F.lit(k))
        reached = reached.union(front.select("start", "id", "hop"))
    return reached


def project_multigraph(held: DataFrame, item: str, actor: str, field: str, most: int | None = None) -> DataFrame:
    """Actors that share items, one parallel edge per field, weight the number shared.

    ``most`` leaves out items with more actors (hubs make pairs by the square).
    """
    rows = held.select(F.col(item).alias("i"), F.col(actor).alias("a"), F.col(field).cast("string").alias("f")).distinct()
    if most is not None:
        rows = rows.join(rows.groupBy("i").count().where(F.col("count") <= most).select("i"), "i", "left_semi")
    pairs = rows.join(rows.select("i", "f", F.col("a").alias("b")), ["i", "f"]).where("a < b")
    return pairs.groupBy(F.col("a").alias("src"), F.col("b").alias("dst"), F.col("f").alias("label")).agg(F.count("*").cast("double").alias("weight"))


def triangles(edges: DataFrame) -> DataFrame:
    """(a, b, c), a < b < c, every triangle of the undirected simple graph; wedges start at the end of less degree."""
    plain = edges.where("src <> dst").select(F.least("src", "dst").alias("x"), F.greatest("src", "dst").alias("y")).distinct()
    deg = degrees(plain.toDF("src", "dst")).select("id", (F.col("indeg") + F.col("outdeg")).alias("deg"))
    ranked = plain.join(deg.toDF("x", "dx"), "x").join(deg.toDF("y", "dy"), "y")
    low = F.struct("dx", "x") < F.struct("dy", "y")
    aimed = ranked.select(F.when(low, F.col("x")).otherwise(F.col("y")).alias("u"), F.when(low, F.col("y")).otherwise(F.col("x")).alias("v"))
    wedge = aimed.join(aimed.toDF("u", "w"), "u").where("v < w")
    closed = wedge.join(plain, (F.col("v") == F.col("x")) & (F.col("w") == F.col("y")))
    return closed.select(F.array_sort(F.array("u", "v", "w")).alias("t")).select(F.col("t")[0].alias("a"), F.col("t")[1].alias("b"), F.col("t")[2].alias("c"))


#: Vertices of a block when triangles are counted.
TRIANGLE_BLOCK = 4096
#: Vertices up to which their numbers are sent to all tasks.
SENT_IDS = 1_000_000


def triangle_count(edges: DataFrame, block: int = TRIANGLE_BLOCK) -> DataFrame:
    """One row: n_triangles of the undirected simple graph, without making wedges.

    Vertices are numbered in key order and cut into blocks of ``block``. The edges from one
    block to another, from the lesser end, are a tile, kept as one row of packed places. A
    task has three blocks i <= j <= k whose three tiles have edges and counts, edge by edge
    of (i, j), the ends that (i, k) and (j, k) have in common, in bits.
    """
    spark = edges.sparkSession
    plain = compact(edges.where("src <> dst").select(F.least("src", "dst").alias("x"), F.greatest("src", "dst").alias("y")).distinct())
    ids = reliable(dense_ids(vertex_keys(plain.toDF("src", "dst")), "id").toDF("id", "k"))
    sent = F.broadcast if ids.count() <= SENT_IDS else lambda df: df
    ends = plain.join(sent(ids.toDF("x", "a")), "x").join(sent(ids.toDF("y", "b")), "y").select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v"))
    at = lambda c: F.floor(F.col(c) / block).cast("int")
    place = (F.col("u") % block * block + F.col("v") % block).cast("int").alias("place")

    def packed(key, rows: pd.DataFrame) -> pd.DataFrame:
        places = np.sort(rows["place"].to_numpy())
        return pd.DataFrame({"i": [key[0]], "j": [key[1]], "cells": [zlib.compress(np.diff(places, prepend=np.int32(0)).astype(np.int32).tobytes(), 1)]})

    tiles = compact(ends.select(at("u").alias("i"), at("v").alias("j"), place).groupBy("i", "j").applyInPandas(packed, "i int, j int, cells binary"))
    keys = tiles.select("i", "j")
    met = reliable(keys.join(keys.toDF("j", "k"), "j").join(keys.toDF("i", "k"), ["i", "k"]).select("i", "j", "k"))
    sides = F.array(*[F.struct(F.col(a).alias("x"), F.col(b).alias("y"), F.lit(n).alias("side")) for n, (a, b) in enumerate(("ij", "ik", "jk"))])
    parts = max(1, min(met.count(), 4 * spark.sparkContext.defaultParallelism))
    dealt = met.select("i", "j", "k", F.explode(sides).alias("s")).select("i", "j", "k", "s.*").join(tiles.toDF("x", "y", "cells"), ["x", "y"])

    def common(rows: pd.DataFrame) -> pd.DataFrame:
        ends = {s: np.divmod(np.cumsum(np.frombuffer(zlib.decompress(c), np.int32)), block) for s, c in zip(rows["side"], rows["cells"], strict=True)}
        bits = []
        for side in (1, 2):
            there = np.zeros((block, block), bool)
            there[ends[side]] = True
            bits.append(np.packbits(there, axis=1).view(np.uint64))
        (a, b), total = ends[0], 0
        for k in range(0, len(a), 1 << 13):
            cut = slice(k, k + (1 << 13))
            total += int(np.bitwise_count(bits[0][a[cut]] & bits[1][b[cut]]).sum())
        return pd.DataFrame({"n": [total]})

    return dealt.repartition(parts, "i", "j", "k").groupBy("i", "j", "k").applyInPandas(common, "n long").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n_triangles"))


def jaccard(edges: DataFrame) -> DataFrame:
    """(a, b, jaccard) of out-neighbour sets, for pairs that share a neighbour."""
    plain = edges.select("src", "dst").distinct()
    size = plain.groupBy("src").agg(F.count("*").alias("n"))
    shared = plain.toDF("a", "d").join(plain.toDF("b", "d"), "d").where("a < b").groupBy("a", "b").agg(F.count("*").alias("both"))
    full = shared.join(size.toDF("a", "na"), "a").join(size.toDF("b", "nb"), "b")
    return full.select("a", "b", (F.col("both") / (F.col("na") + F.col("nb") - F.col("both"))).alias("jaccard"))
