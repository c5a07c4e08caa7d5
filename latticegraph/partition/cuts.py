"""Cuts along the vertex axes, and the blocks that all three cuts make.

A strip holds the edges of a slice that point into one range of vertices (or leave
one); a dice cuts the strip by its other end. ``strip_token`` stands for the strip
wherever Spark hashes: tokens are chosen so that q strips fill q hash partitions,
one each.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticegraph.cube import GraphCube
from latticegraph.partition import slices
from latticegraph.session import bucketed, reliable, tune

AXES = {"dst": "src", "src": "dst"}


def _murmur_int(value: int, seed: int = 42) -> int:
    """Spark's hash of an INT."""
    m = 0xFFFFFFFF
    k = value * 0xCC9E2D51 & m
    k = (k << 15 | k >> 17) & m
    h = seed ^ (k * 0x1B873593 & m)
    h = (h << 13 | h >> 19) & m
    h = (h * 5 + 0xE6546B64) & m ^ 4
    h ^= h >> 16
    h = h * 0x85EBCA6B & m
    h ^= h >> 13
    h = h * 0xC2B2AE35 & m
    h ^= h >> 16
    return h - (1 << 32) if h >> 31 else h


def tokens(q: int) -> list[int]:
    """For each partition 0..q-1 the least INT that Spark's hash partitioning sends there."""
    found: dict[int, int] = {}
    t = 0
    while len(found) < q:
        found.setdefault(_murmur_int(t) % q, t)
        t += 1
    return [found[k] for k in range(q)]


def axis_cut(edges: DataFrame, parts: int, axis: str, how: str = "range_edges") -> Column:
    """The part of an edge's ``axis`` end: ranges of equal edges or of equal vertices, or a hash."""
    if parts <= 1:
        return F.lit(0)
    whole = dict(edges.dtypes)[axis] in ("bigint", "int")
    if how == "hash" or not whole:  # ranges need ordered numbers; keys of text go by their hash
        number = F.col(axis) if whole else F.xxhash64(axis)
        return F.pmod(number, F.lit(parts)).cast("int")
    base = edges if how == "range_edges" else edges.select(axis).distinct()
    return slices.above(F.col(axis), slices.boundaries(base, axis, parts))


def cut_strips(edges: DataFrame, q: int, axis: str = "dst", how: str = "range_edges") -> DataFrame:
    return edges.withColumn("strip_id", axis_cut(edges, q, axis, how))


def cut_dices(edges: DataFrame, r: int, axis: str = "src", how: str = "range_edges") -> DataFrame:
    return edges.withColumn("dice_id", axis_cut(edges, r, axis, how))


UNITS = {"strip": ("strip_id",), "slice": ("slice_id", "strip_id"), "dice": ("slice_id", "strip_id", "dice_id")}


@dataclass(frozen=True)
class AccessPlan:
    """What one task works on ("strip", "slice": a strip of one slice, "dice"), and the order of blocks inside a task."""

    unit: str
    order: tuple[str, ...]


def access_plan(n_edges: int, p: int, q: int, r: int, cores: int, app: str = "rank", most: int = 64_000_000) -> AccessPlan:
    """The coarsest unit with a block for every core and none above ``most`` edges on average. Rank programs go strip
    after strip, so that a strip's vertices are done before the next begins; others slice after slice."""
    sizes = {"strip": q, "slice": p * q, "dice": p * q * r}
    fit = [u for u, n in sizes.items() if n >= cores and n_edges <= n * most]
    unit = fit[0] if fit else max(sizes, key=lambda u: sizes[u])
    return AccessPlan(unit, ("strip_id", "slice_id", "dice_id") if app == "rank" else ("slice_id", "strip_id", "dice_id"))


@dataclass(frozen=True)
class Blocks:
    """A cube's edges with slice_id, strip_id, dice_id and strip_token, partitioned by token and kept in reliable storage.

    One token, and so one task, stands for one block of ``unit``. Spark joins on the
    blocks as they lie, without moving edges, when there are at least
    spark.sql.shuffle.partitions of them; with fewer it prefers more parallel tasks.
    Both indexes are derived where the edges are, without a shuffle, once, when first asked for.
    """

    vertices: DataFrame
    edges: DataFrame
    p: int
    q: int
    r: int
    axis: str
    unit: str = "strip"
    held: dict = field(default_factory=dict, compare=False, repr=False)

    @property
    def tasks(self) -> int:
        """Blocks of the unit."""
        return {"strip": self.q, "slice": self.p * self.q, "dice": self.p * self.q * self.r}[self.unit]

    def _once(self, name: str, by: str, make) -> DataFrame:
        key = (name, id(self.edges))
        if key not in self.held:
            self.held[key] = bucketed(make(), by, self.tasks, ["id"])
        return self.held[key]

    @property
    def index(self) -> DataFrame:
        """(strip_token, id): every block in which a vertex is a far end."""
        return self._once("far", "strip_token", lambda: self.edges.select("strip_token", F.col(AXES[self.axis]).alias("id")).distinct())

    @property
    def home(self) -> DataFrame:
        """(strip_token, id): every vertex once, in the strip of its own edges, or, without any, in one told by its hash;
        partitioned as the edges are, so new states are made where messages are folded. For blocks whose unit is the strip."""

        def make() -> DataFrame:
            own = self.edges.select("strip_token", F.col(self.axis).alias("id")).distinct()
            rest = self.vertices.select("id").join(own.select("id"), "id", "left_anti")
            token = F.element_at(F.lit(tokens(self.q)), F.pmod(F.xxhash64("id"), F.lit(self.q)).cast("int") + 1)
            return own.unionByName(rest.select(token.alias("strip_token"), "id")).repartition(self.q, "strip_token")

        return self._once("home", "strip_token", make)

    @property
    def border(self) -> DataFrame:
        """(id): vertices whose own edges lie in more than one block; only their partial results need a second fold."""
        own = lambda: self.edges.select("strip_token", F.col(self.axis).alias("id")).distinct().groupBy("id").agg(F.count("*").alias("n")).where("n > 1").select("id")
        return self._once("border", "id", own)


def partition_graph(cube: GraphCube, p: int = 1, q: int = 1, r: int = 1, axis: str = "dst", how: str = "range_edges", slicing: str = "quantile", keep: bool = True, unit: str = "auto", mode: str = "user", app: str = "rank", runs: str | None = None, graph: str = "") -> Blocks:
    """Slices, then strips, then dices; one shuffle of the edges. r = 0 means no dice level and counts as 1.

    mode: "user" takes p, q and r as given, "estimate" works them out from the
    session's memory and cores, "learned" from the runs recorded in ``runs`` for this
    app, graph and machine. unit: what one task works on; "auto" asks the access plan.
    """
    spark = cube.edges.sparkSession
    tune(spark)
    if mode != "user":
        from latticegraph.tuning import choose

        found = choose.chosen(cube, mode, app, runs, graph)
        p, q, r = found.p, found.q, found.r
    p, q, r = max(p, 1), max(q, 1), max(r, 1)
    cores = spark.sparkContext.defaultParallelism
    n_edges = 0 if q >= cores or unit != "auto" else cube.edges.count()
    plan = access_plan(n_edges, p, q, r, cores, app)
    unit = plan.unit if unit == "auto" else unit
    by = {"quantile": slices.slice_by_quantile, "breaks": slices.slice_by_breaks, "label": slices.slice_by_label}[slicing]
    edges = by(cube.edges, p) if p > 1 else cube.edges.withColumn("slice_id", F.lit(0))
    # cuts are told from the cube's own frame, which keeps its counts of values for other cuts of it
    edges = edges.withColumns({"strip_id": axis_cut(cube.edges, q, axis, how), "dice_id": axis_cut(cube.edges, r, AXES[axis], how)})
    number, blocks = {"strip": (F.col("strip_id"), q), "slice": (F.col("slice_id") * q + F.col("strip_id"), p * q), "dice": ((F.col("slice_id") * q + F.col("strip_id")) * r + F.col("dice_id"), p * q * r)}[unit]
    token = F.element_at(F.lit(tokens(blocks)), number + 1)
    edges = edges.withColumn("strip_token", token).repartition(blocks, "strip_token")
    if not keep:
        return Blocks(cube.vertices, edges.sortWithinPartitions(*plan.order, "src", "dst"), p, q, r, axis, unit)
    counts = {"slice_id": p, "strip_id": q, "dice_id": r}
    inside = [k for k in plan.order if counts[k] > 1 and k not in UNITS[unit]]  # what a task's blocks differ in
    kept = bucketed(edges, "strip_token", blocks, [*inside, axis])
    return Blocks(reliable(cube.vertices), kept, p, q, r, axis, unit)


def partition_cubes(cube: GraphCube, reads: str, **cuts) -> dict[str, Blocks]:
    """The cubes a program reads: "in" (strips of destinations), "out" (strips of sources), or "both"."""
    axes = {"in": ("dst",), "out": ("src",), "both": ("dst", "src")}[reads]
    return {axis: partition_graph(cube, axis=axis, **cuts) for axis in axes}


def block_sizes(edges: DataFrame) -> DataFrame:
    """Edges at every level of blocks: all, slice, strip, dice (nulls above the level)."""
    return edges.rollup("slice_id", "strip_id", "dice_id").agg(F.count("*").alias("n_edges"), F.grouping_id().cast("int").alias("level"))


def balance(edges: DataFrame) -> DataFrame:
    """One row: blocks, mean and largest size, their ratio, standard deviation, Gini index of non-empty dices."""
    sizes = edges.groupBy("slice_id", "strip_id", "dice_id").agg(F.count("*").alias("n"))
    # blocks are few by choice of p, q and r, so one window over them is small
    from pyspark.sql import Window

    ranked = sizes.withColumn("k", F.row_number().over(Window.partitionBy(F.lit(0)).orderBy("n")))
    return ranked.agg(
        F.count("*").alias("n_blocks"),
        F.avg("n").alias("mean_edges"),
        F.max("n").alias("max_edges"),
        (F.max("n") / F.avg("n")).alias("max_over_mean"),
        F.coalesce(F.stddev_pop("n"), F.lit(0.0)).alias("stddev_edges"),
        ((2 * F.sum(F.col("k") * F.col("n"))) / (F.count("*") * F.sum("n")) - (F.count("*") + 1) / F.count("*")).alias("gini"),
    )


def refine(edges: DataFrame, most: int) -> DataFrame:
    """Only blocks above ``most`` edges are cut again, by a hash of their far end, into as many ``sub_id`` as needed."""
    keys = ["slice_id", "strip_id", "dice_id"]
    heavy = edges.groupBy(*keys).agg(F.count("*").alias("__n")).where(F.col("__n") > most)
    joined = edges.join(F.broadcast(heavy), keys, "left")
    return joined.withColumn("sub_id", F.when(F.col("__n").isNull(), F.lit(0)).otherwise(F.pmod(F.xxhash64("src", "dst"), F.ceil(F.col("__n") / most))).cast("int")).drop("__n")


def hub_report(edges: DataFrame, k: int) -> DataFrame:
    """The k heaviest destinations, with their in-degree and the dices they spread over."""
    return edges.groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("indeg"), F.countDistinct("dice_id").alias("n_dices")).orderBy(F.desc("indeg"), "id").limit(k)
