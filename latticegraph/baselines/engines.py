"""Baseline strategies for one sum-fold superstep program; all give the answers of the block engine.

vertex_adjacency: the whole graph as adjacency lists, one row per vertex.
shard_window: destination shards one after another, each loading its in-edges in
windows of their sources; optionally later shards see states of this pass.
edge_stream: one pass writes an update per edge, another reads and folds them.
plain_join: a join and an aggregate without any layout.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticegraph.cube import GraphCube
from latticegraph.partition.cuts import axis_cut
from latticegraph.runtime.program import VertexProgram
from latticegraph.session import fresh_path, reliable

FOLD = {"sum": F.sum, "min": F.min, "max": F.max}
HUB_MOST = 5_000_000


def _start(cube: GraphCube, program: VertexProgram) -> DataFrame:
    return cube.vertices.select("id", program.init.alias("x"))


def _next(cube: GraphCube, state: DataFrame, folded: DataFrame, program: VertexProgram) -> DataFrame:
    base = state if program.needs_old else cube.vertices.select("id").withColumn("x", F.lit(None).cast("double"))
    return base.join(folded, "id", "left").select("id", program.apply(F.col("x"), F.col("acc")).alias("x"))


def plain_join(program: VertexProgram, cube: GraphCube, iters: int) -> DataFrame:
    state = _start(cube, program)
    for _ in range(iters):
        sent = cube.edges.join(state.withColumnRenamed("id", "src"), "src").withColumn("m", program.message(F.col("x")))
        folded = sent.groupBy(F.col("dst").alias("id")).agg(FOLD[program.combine]("m").alias("acc"))
        state = _next(cube, state, folded, program)
        if program.needs_old:
            state = reliable(state)
    return state


def vertex_adjacency(program: VertexProgram, cube: GraphCube, iters: int) -> DataFrame:
    """Lists grow with a vertex's degree: that is the weakness shown, so hubs above HUB_MOST are refused."""
    most = cube.vertices.agg(F.max("outdeg")).first()[0] or 0
    if most > HUB_MOST:
        raise ValueError(f"a vertex has {most} edges; adjacency lists would not fit")
    lists = reliable(cube.edges.groupBy("src").agg(F.collect_list(F.struct("dst", "prob", "weight")).alias("out")))
    state = _start(cube, program)
    for _ in range(iters):
        sent = lists.join(state.withColumnRenamed("id", "src"), "src").select("x", F.explode("out").alias("e")).select("x", "e.*").withColumn("m", program.message(F.col("x")))
        folded = sent.groupBy(F.col("dst").alias("id")).agg(FOLD[program.combine]("m").alias("acc"))
        state = _next(cube, state, folded, program)
        if program.needs_old:
            state = reliable(state)
    return state


def shard_window(program: VertexProgram, cube: GraphCube, iters: int, shards: int = 4, fresh: bool = False) -> DataFrame:
    """Shards are ranges of destinations with about equal edges. fresh: later shards read what earlier ones wrote in the same pass."""
    place = lambda c: axis_cut(cube.edges, shards, "dst").alias(c)
    edges = reliable(cube.edges.select("*", place("shard")).repartition("shard").sortWithinPartitions("shard", "src"))
    vertices = reliable(cube.vertices.select("id", F.col("id").alias("dst")).select("id", place("shard")))
    state = reliable(vertices.join(_start(cube, program), "id").select("id", "shard", "x"))
    for _ in range(iters):
        done = None
        seen = state
        for s in range(shards):
            source = seen.select(F.col("id").alias("src"), "x")
            sent = edges.where(F.col("shard") == s).join(source, "src").withColumn("m", program.message(F.col("x")))
            folded = sent.groupBy(F.col("dst").alias("id")).agg(FOLD[program.combine]("m").alias("acc"))
            own = state.where(F.col("shard") == s).join(folded, "id", "left").select("id", "shard", program.apply(F.col("x"), F.col("acc")).alias("x"))
            if fresh:
                own = reliable(own)
                seen = seen.where(F.col("shard") != s).unionByName(own)
            done = own if done is None else done.unionByName(own)
        state = reliable(done)
    return state.select("id", "x")


def edge_stream(program: VertexProgram, cube: GraphCube, iters: int) -> DataFrame:
    """Every update is written and read again, without folding where it arises."""
    spark = cube.edges.sparkSession
    state = _start(cube, program)
    for _ in range(iters):
        path = fresh_path(spark, "updates")
        sent = cube.edges.join(state.withColumnRenamed("id", "src"), "src").select(F.col("dst").alias("id"), program.message(F.col("x")).alias("m"))
        sent.write.parquet(path)
        folded = spark.read.parquet(path).groupBy("id").agg(FOLD[program.combine]("m").alias("acc"))
        state = reliable(_next(cube, state, folded, program))
    return state


ENGINES = {"vertex_adjacency": vertex_adjacency, "shard_window": shard_window, "edge_stream": edge_stream, "plain_join": plain_join}
