"""Connected components and shortest paths."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticegraph.operators.joins import PARTS, looked_up
from latticegraph.session import reliable


def components(edges: DataFrame, algo: str = "star", vertices: DataFrame | None = None, max_iter: int | None = None) -> DataFrame:
    """(id, comp): the least id reachable when direction is ignored.

    "label": every vertex takes its neighbours' least label until none changes, and
    only vertices that changed send; as many steps as the diameter. "star": the
    same step for the vertex and for the root it points at, and a pointer jump, so trees
    merge whole and long paths halve. Given ``max_iter``,
    more steps than that are an error. Labels reach the neighbours of a hub, and the
    members of a giant component, by way of at most PARTS ports a key.
    """
    plain = edges.where("src <> dst")
    both = reliable(plain.select(F.col("src").alias("a"), F.col("dst").alias("b")).union(plain.select("dst", "src")).distinct().withColumn("part", F.pmod(F.xxhash64("a"), F.lit(PARTS))))
    ports = reliable(both.select("b", "part").distinct())
    ids = vertices.select("id") if vertices is not None else edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    labels = reliable(ids.select("id", F.col("id").alias("comp"), F.lit(True).alias("changed")))
    for step in count(1):
        front = labels.where("changed").select(F.col("id").alias("b"), "comp") if algo == "label" else labels.select(F.col("id").alias("b"), "comp")
        near = both.join(ports.join(front, "b"), ["b", "part"]).groupBy(F.col("a").alias("id")).agg(F.min("comp").alias("near"))
        held = labels.select("id", "comp")
        if algo == "star":
            # what a vertex hears goes to the root it points at too, so whole trees are hooked at once
            both_ends = F.explode(F.array(F.struct("id", "near"), F.struct(F.col("comp").alias("id"), "near"))).alias("e")
            near = near.join(held, "id").select(both_ends).select("e.id", "e.near").groupBy("id").agg(F.min("near").alias("near"))
            held = looked_up(held, labels.select(F.col("id").alias("comp"), F.col("comp").alias("up")), "comp", "id", "left")
        else:
            held = held.withColumn("up", F.col("comp"))
        lowered = held.join(near, "id", "left").select("id", F.col("comp").alias("was"), F.least("comp", F.coalesce("near", "comp"), F.coalesce("up", "comp")).alias("comp"))
        labels = reliable(lowered.select("id", "comp", (F.col("comp") < F.col("was")).alias("changed")))
        if labels.where("changed").isEmpty():
            break
        if step == max_iter:
            raise RuntimeError(f"not done after {max_iter} steps")
    return labels.select("id", "comp")


def sssp(edges: DataFrame, sources: DataFrame, weight: str = "weight", max_iter: int | None = None) -> DataFrame:
    """(id, dist) of every vertex reached from ``sources`` (id). weight "hops" counts edges. Only improved vertices send, until none is, the hubs by way of at most PARTS ports. Edges without ends or weight do not count."""
    cost = F.lit(1.0) if weight == "hops" else F.col(weight)
    if weight != "hops" and edges.where(F.col(weight) < 0).limit(1).count():
        raise ValueError("negative weights")
    steps = edges.where(F.col("src").isNotNull() & F.col("dst").isNotNull() & cost.isNotNull()).groupBy("src", "dst").agg(F.min(cost).alias("w"))
    dist = reliable(sources.select("id", F.lit(0.0).alias("dist"), F.lit(True).alias("fresh")))
    steps = reliable(steps.withColumn("part", F.pmod(F.xxhash64("dst"), F.lit(PARTS))))
    ports = reliable(steps.select("src", "part").distinct())
    for step in count(1):
        sent = ports.join(dist.where("fresh").select(F.col("id").alias("src"), "dist"), "src")
        moved = steps.join(sent, ["src", "part"]).groupBy(F.col("dst").alias("id")).agg(F.min(F.col("dist") + F.col("w")).alias("new"))
        joined = dist.select("id", F.col("dist").alias("was")).join(moved, "id", "full")
        better = F.col("was").isNull() | (F.col("new") < F.col("was"))
        dist = reliable(joined.select("id", F.least(F.coalesce("was", "new"), F.coalesce("new", "was")).alias("dist"), F.coalesce(better, F.lit(False)).alias("fresh")))
        if dist.where("fresh").isEmpty():
            break
        if step == max_iter:
            raise RuntimeError(f"not done after {max_iter} steps")
    return dist.select("id", "dist")
