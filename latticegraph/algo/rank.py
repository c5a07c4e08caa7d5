"""Ranking: all variants start at one per vertex and add (1 - damping), so the total is near the vertex count."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticegraph.cube import GraphCube
from latticegraph.partition.cuts import Blocks, partition_graph
from latticegraph.partition.slices import select_slices
from latticegraph.runtime.program import VertexProgram, run
from latticegraph.session import reliable


def rank_program(damping: float = 0.85) -> VertexProgram:
    """Each edge hands on its source's rank times its transition share."""
    return VertexProgram(F.lit(1.0), lambda x: x * F.col("prob"), "sum", lambda old, acc: (1 - damping) + damping * F.coalesce(acc, F.lit(0.0)))


def pagerank(blocks: Blocks, iters: int = 5, damping: float = 0.85, tol: float | None = None, level: str = "direct", ordered: bool = False, start: DataFrame | None = None) -> DataFrame:
    """(id, rank). Ranks of sinks leave the graph."""
    return run(blocks, rank_program(damping), iters, level, tol, ordered=ordered, start=start).withColumnRenamed("x", "rank")


def pagerank_normalised(cube: GraphCube, iters: int = 5, damping: float = 0.85, personal: Sequence | None = None, dangling: str = "redistribute") -> DataFrame:
    """Ranks that sum to one; sinks hand theirs to all vertices ("redistribute") or drop it; ``personal`` names the restart set."""
    n = cube.vertices.count()
    chosen = F.col("id").isin(list(personal)) if personal is not None else F.lit(True)
    restart = F.when(chosen, 1.0 / (len(personal) if personal is not None else max(n, 1))).otherwise(0.0)
    facts = reliable(cube.vertices.select("id", restart.alias("restart"), (F.col("outdeg") == 0).alias("sink")))
    state = facts.select("id", "sink", "restart", F.col("restart").alias("x"))
    for _ in range(iters):
        folded = cube.edges.join(state.select(F.col("id").alias("src"), "x"), "src").groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("x") * F.col("prob")).alias("acc"))
        lost = state.agg(F.coalesce(F.sum(F.when(F.col("sink"), F.col("x"))), F.lit(0.0)).alias("lost")) if dangling == "redistribute" else None
        joined = facts.join(folded, "id", "left")
        spread = F.lit(0.0)
        if lost is not None:
            joined, spread = joined.crossJoin(F.broadcast(lost)), F.col("lost") * F.col("restart")  # one row
        state = reliable(joined.select("id", "sink", "restart", ((1 - damping) * F.col("restart") + damping * (F.coalesce("acc", F.lit(0.0)) + spread)).alias("x")))
    return state.select("id", F.col("x").alias("rank"))


def pagerank_pruned(cube: GraphCube, weights: tuple[float, float], iters: int = 5, renormalise: bool = False, **cuts) -> DataFrame:
    """Ranks from the edges of a weight range only: less reading for less accuracy."""
    kept = select_slices(cube.edges, weights=weights)
    if renormalise:
        from latticegraph.cube import transition

        kept = transition(kept.drop("prob"))
    return pagerank(partition_graph(cube.with_edges(kept), **cuts), iters)


def influence(edges: DataFrame, labels: Sequence[str], iters: int = 5, **cuts) -> DataFrame:
    """Ranks over the parallel edges of the chosen labels together."""
    from latticegraph.cube import build_cube

    return pagerank(partition_graph(build_cube(select_slices(edges, labels=labels)), **cuts), iters)


def top(ranks: DataFrame, k: int, column: str = "rank") -> DataFrame:
    return ranks.orderBy(F.desc(column), "id").limit(k)


def rounded(df: DataFrame, *columns: str, digits: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) for c in columns})


def rank_error(exact: DataFrame, other: DataFrame, k: int = 20, column: str = "rank") -> DataFrame:
    """One row: mean and largest absolute difference, and the share of the exact top k that the other's top k holds."""
    both = exact.select("id", F.col(column).alias("a")).join(other.select("id", F.col(column).alias("b")), "id", "full")
    gap: Column = F.abs(F.coalesce("a", F.lit(0.0)) - F.coalesce("b", F.lit(0.0)))
    sums = both.agg(F.avg(gap).alias("l1_mean"), F.max(gap).alias("l_inf"))
    shared = top(exact, k, column).select("id").join(top(other, k, column).select("id"), "id").agg((F.count("*") / k).alias("top_overlap"))
    return sums.crossJoin(shared)


def kendall(exact: DataFrame, other: DataFrame, k: int = 20, column: str = "rank", digits: int = 6) -> DataFrame:
    """One row: Kendall's tau of both ranks over the exact top k (k rows meet k rows); values equal to ``digits`` count as ties."""
    first = rounded(exact, column, digits=digits)
    kept = top(first, k, column).select("id", F.col(column).alias("x")).join(rounded(other, column, digits=digits).select("id", F.col(column).alias("y")), "id")
    kept = reliable(kept)
    pairs = kept.join(F.broadcast(kept.toDF("j", "u", "v")), F.col("id") < F.col("j"))
    return pairs.agg((F.sum(F.signum(F.col("x") - F.col("u")) * F.signum(F.col("y") - F.col("v"))) / F.count("*")).alias("tau"))
