"""Products, components and shortest paths as vertex programs on blocks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticegraph.partition.cuts import Blocks
from latticegraph.runtime.program import VertexProgram, run


def product_program(transpose: bool = False, value: str = "weight") -> VertexProgram:
    """Row sums of matrix entries times the vector: rows are sources, or destinations when transposed."""
    return VertexProgram(F.lit(1.0), lambda x: x * F.col(value), "sum", lambda old, acc: acc, reads="in" if transpose else "out")


def component_program() -> VertexProgram:
    """The least id among a vertex and its neighbours on either side, until none changes."""
    return VertexProgram(F.col("id"), lambda x: x, "min", lambda old, acc: F.least(old, acc), True, "both", "unchanged")


def path_program(weight: str | Column = "weight") -> VertexProgram:
    """The least distance over all in-edges; null is not reached yet."""
    cost = F.lit(1.0) if weight == "hops" else F.col(weight) if isinstance(weight, str) else weight
    return VertexProgram(F.lit(None).cast("double"), lambda x: x + cost, "min", lambda old, acc: F.least(old, acc), True, "in", "unchanged")


def spmv(blocks: Blocks, x: DataFrame, times: int = 1, value: str = "weight") -> DataFrame:
    """(id, y) of A x on strips of sources, or of the transpose on strips of destinations, ``times`` times; rows without entries are left out."""
    program = product_program(blocks.axis == "dst", value)
    return run(blocks, program, times, start=x.select("id", "x")).where("x is not null").withColumnRenamed("x", "y")


def components(cubes: dict[str, Blocks], max_iter: int | None = None, **how) -> DataFrame:
    """(id, comp) over both cubes; as many supersteps as the longest shortest path."""
    return run(cubes, component_program(), max_iter, **how).withColumnRenamed("x", "comp")


def sssp(blocks: Blocks, sources: DataFrame, weight: str = "weight", max_iter: int | None = None, **how) -> DataFrame:
    """(id, dist) of every vertex that ``sources`` (id) reach."""
    if weight != "hops" and not blocks.edges.where(F.col(weight) < 0).isEmpty():
        raise ValueError("negative weights")
    marked = sources.select("id", F.lit(0.0).alias("x")).distinct()
    start = blocks.vertices.select("id").join(marked, "id", "left")
    return run(blocks, path_program(weight), max_iter, start=start, **how).where("x is not null").withColumnRenamed("x", "dist")
