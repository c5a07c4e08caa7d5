"""Metadata of a stored cube: head, block tags and the three block indexes with the vertex index."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KEYS = ("slice_id", "strip_id", "dice_id")


def graph_head(edges: DataFrame, directed: bool = True) -> DataFrame:
    """One row on the whole graph; mean degree is E / V, or 2 E / V undirected."""
    from latticegraph.cube import degrees

    ends = degrees(edges).agg(F.count("*").alias("n_vertices"), F.max("indeg").alias("max_indeg"), F.max("outdeg").alias("max_outdeg"))
    body = edges.agg(F.count("*").alias("n_edges"), F.min("weight").alias("w_lo"), F.max("weight").alias("w_hi"))
    return ends.crossJoin(body).withColumn("avg_degree", F.col("n_edges") * F.lit(1.0 if directed else 2.0) / F.col("n_vertices"))


def partition_tag(edges: DataFrame) -> DataFrame:
    """One row per block: edges, ranges of both ends, range of weights."""
    return edges.groupBy(*KEYS).agg(
        F.count("*").alias("n_edges"),
        F.min("src").alias("src_lo"),
        F.max("src").alias("src_hi"),
        F.min("dst").alias("dst_lo"),
        F.max("dst").alias("dst_hi"),
        F.min("weight").alias("w_lo"),
        F.max("weight").alias("w_hi"),
    )


def vertex_index(edges: DataFrame) -> DataFrame:
    """(id, role, slice_id, strip_id, dice_id): the blocks a vertex stands in, as source or destination."""
    role = lambda c: edges.select(F.col(c).alias("id"), F.lit(c).alias("role"), *KEYS)
    return role("src").union(role("dst")).distinct()


def dice_index(edges: DataFrame) -> DataFrame:
    return edges.groupBy(*KEYS).agg(F.count("*").alias("n_edges"))


def strip_index(edges: DataFrame) -> DataFrame:
    """Each strip with its dices as a sorted list slice:dice, comma-joined."""
    part = F.concat_ws(":", F.col("slice_id").cast("string"), F.col("dice_id").cast("string"))
    return edges.select("strip_id", "slice_id", "dice_id").distinct().groupBy("strip_id").agg(F.count("*").alias("n_dices"), F.array_join(F.array_sort(F.collect_list(part)), ",").alias("dices"))


def slice_index(edges: DataFrame) -> DataFrame:
    """Each slice with its strips and dices as a sorted list strip:dice, comma-joined."""
    part = F.concat_ws(":", F.col("strip_id").cast("string"), F.col("dice_id").cast("string"))
    return edges.select(*KEYS).distinct().groupBy("slice_id").agg(F.countDistinct("strip_id").alias("n_strips"), F.count("*").alias("n_dices"), F.array_join(F.array_sort(F.collect_list(part)), ",").alias("dices"))


def border_vertices(edges: DataFrame) -> DataFrame:
    """Vertices that are a source in more than one strip."""
    return edges.groupBy(F.col("src").alias("id")).agg(F.countDistinct("strip_id").alias("n_strips")).where("n_strips > 1")


def blocks_of(edges: DataFrame, ids: DataFrame) -> DataFrame:
    return vertex_index(edges).join(ids, "id", "left_semi").select(*KEYS).distinct()


def edges_of(edges: DataFrame, ids: DataFrame) -> DataFrame:
    """Edges that touch ``ids``; only their blocks are looked at where the edges come from a stored cube."""
    found = edges.join(F.broadcast(blocks_of(edges, ids)), list(KEYS), "left_semi").select(*edges.columns)
    src, dst = ids.select(F.col("id").alias("src")), ids.select(F.col("id").alias("dst"))
    out = found.join(src, "src", "left_semi").select(*edges.columns)
    return out.union(found.join(dst, "dst", "left_semi").join(src, "src", "left_anti").select(*edges.columns))
