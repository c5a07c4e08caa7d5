"""Multi-label classification over the parallel edges of a peer multigraph, after published formulations."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticegraph.cube import project_multigraph, symmetrise
from latticegraph.operators.joins import looked_up
from latticegraph.session import reliable


def edge_classify(held: DataFrame, item: str, actor: str, activity: str, most: int | None = None) -> DataFrame:
    """Peers of a heterogeneous graph: one parallel edge per class of the items two actors share."""
    return project_multigraph(held, item, actor, activity, most)


def slice_shares(edges: DataFrame) -> DataFrame:
    """(label, i, j, v): per slice, what share of i's weight lies with j; ``edges`` are taken in both directions."""
    both = symmetrise(edges)
    total = both.groupBy("label", "src").agg(F.sum("weight").alias("t"))
    return both.join(total, ["label", "src"]).select("label", F.col("src").alias("i"), F.col("dst").alias("j"), (F.col("weight") / F.col("t")).alias("v"))


def agreement(shares: DataFrame, seeds: DataFrame) -> dict[str, float]:
    """Per slice, how well neighbours' known labels give a known vertex's own (it is never its own neighbour)."""
    given = shares.join(seeds.select(F.col("id").alias("j"), F.col("tag").alias("tag")), "j").groupBy("label", "i", "tag").agg(F.sum("v").alias("s"))
    right = given.join(seeds.select(F.col("id").alias("i"), "tag"), ["i", "tag"]).groupBy("label").agg(F.sum("s").alias("right"))
    asked = given.join(seeds.select(F.col("id").alias("i")).distinct(), "i").groupBy("label").agg(F.sum("s").alias("all"))
    found = {r.label: float(r["right"] / r["all"]) if r["all"] else 0.0 for r in asked.join(right, "label", "left").fillna(0.0).collect()}
    total = sum(found.values())
    return {k: v / total for k, v in found.items()} if total else {k: 1 / len(found) for k in found}


def multilabel_propagate(edges: DataFrame, seeds: DataFrame, iters: int = 3, keep: float = 0.8, clamp: bool = True, theta: dict[str, float] | None = None, learn: bool = False) -> DataFrame:
    """(id, tag, score). ``seeds`` is (id, tag); slices weigh alike unless given (``theta``) or learned from the seeds."""
    shares = reliable(slice_shares(edges.fillna({"label": ""})))
    known = reliable(seeds.select("id", "tag").distinct())
    labels = sorted(r[0] for r in shares.select("label").distinct().collect())
    weight = agreement(shares, known) if learn else theta or {m: 1 / len(labels) for m in labels}
    table = F.create_map(*[F.lit(x) for m in labels for x in (m, float(weight.get(m, 0.0)))]) if labels else None
    if table is None:
        return known.withColumn("score", F.lit(1.0))
    mixed = reliable(shares.groupBy("i", "j").agg(F.sum(F.col("v") * F.element_at(table, F.col("label"))).alias("v")))
    start = known.withColumn("score", F.lit(1.0))
    state = start
    for _ in range(iters):
        moved = mixed.join(state.withColumnRenamed("id", "j"), "j").groupBy(F.col("i").alias("id"), "tag").agg((F.sum(F.col("v") * F.col("score")) * keep).alias("score"))
        new = moved.union(start.withColumn("score", F.lit(1 - keep))).groupBy("id", "tag").agg(F.sum("score").alias("score"))
        if clamp:
            new = new.join(known.select("id").distinct(), "id", "left_anti").union(start)
        state = reliable(new)
    return state


def multilabel_shared(held: DataFrame, seeds: DataFrame, iters: int = 3, keep: float = 0.8) -> DataFrame:
    """``multilabel_propagate`` on the graph of ids that hold a common item, its pairs never made.

    ``held`` is (id, item, n), n > 1 the holders of the item; the weight of two ids is
    the number of items both hold. Scores go to the items and from there to all
    holders; what an id sent itself is taken off again, its count of messages too,
    so that a tag no other holder has does not come back.
    """
    held = reliable(held.select("id", "item", "n"))
    known = reliable(seeds.select("id", "tag").distinct())
    size = reliable(held.groupBy("id").agg(F.sum(F.col("n") - 1).alias("t"), F.count("*").alias("own")))
    start = known.withColumn("score", F.lit(1.0))
    state = start
    for _ in range(iters):
        items = held.join(state, "id").groupBy("item", "tag").agg(F.sum("score").alias("s"), F.count("*").alias("c"))
        got = looked_up(held, items, "item", "id").groupBy("id", "tag").agg(F.sum("s").alias("s"), F.sum("c").alias("c"))
        rest = got.join(size, "id").join(state, ["id", "tag"], "left").where(F.col("c") > F.when(F.col("score").isNull(), F.lit(0)).otherwise(F.col("own")))
        score = keep * (F.col("s") - F.col("own") * F.coalesce("score", F.lit(0.0))) / F.col("t")
        new = rest.select("id", "tag", score.alias("score"))
        state = reliable(new.join(known.select("id").distinct(), "id", "left_anti").union(start))
    return state


def assign(scores: DataFrame, threshold: float) -> DataFrame:
    return scores.where(F.col("score") >= threshold).select("id", "tag")
