"""Vertex programs and the superstep that runs them over blocks.

A program gives Columns, never per-row Python: a start value, the message along an
edge, how messages combine, and the new value. A superstep sends states to the
strips that need them (edges stay where they are), folds messages inside blocks,
then across blocks, and applies the result to every vertex.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace
from itertools import count

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticegraph.partition.cuts import AXES, Blocks
from latticegraph.session import bucketed, reliable

LEVELS = {"block": ["strip_token"], "dice": ["slice_id", "strip_id", "dice_id"], "strip": ["slice_id", "strip_id"], "slice": ["slice_id"], "vertex": []}
#: States of at most this many vertices (counted first) are broadcast whole; beyond it they are sent by the vertex index.
WHOLE_STATE = 1_000_000


@dataclass(frozen=True)
class Fold:
    """How messages combine: inside a block, and partial results across blocks."""

    inside: Callable[[Column], Column]
    across: Callable[[Column], Column]


FOLD = {"sum": Fold(F.sum, F.sum), "min": Fold(F.min, F.min), "max": Fold(F.max, F.max), "count": Fold(F.count, F.sum)}


@dataclass(frozen=True)
class VertexProgram:
    """init: Column over vertices; message(state, edges' columns); combine: sum, min, max, count or a Fold; apply(old, folded).

    reads: the cubes it needs, "in" (messages from sources to destinations), "out"
    (the other way) or "both". halt: "unchanged" ends a run once no state changes.
    """

    init: Column
    message: Callable[[Column], Column]
    combine: str | Fold
    apply: Callable[[Column, Column], Column]
    needs_old: bool = False
    reads: str = "in"
    halt: str | None = None

    @property
    def fold(self) -> Fold:
        return FOLD[self.combine] if isinstance(self.combine, str) else self.combine


def as_cubes(blocks: Blocks | dict[str, Blocks]) -> list[Blocks]:
    return list(blocks.values()) if isinstance(blocks, dict) else [blocks]


def scatter(blocks: Blocks, state: DataFrame, by_index: bool | str) -> DataFrame:
    """Edges with the state ``x`` of their far end.

    True sends states by the vertex index, to the blocks that hold the vertex;
    False, where the caller has checked that the state is small enough, to all;
    "none" does without the index and moves the edges.
    """
    far = AXES[blocks.axis]
    if by_index == "none":
        return blocks.edges.join(state.select(F.col("id").alias(far), "x").hint("shuffle_hash"), far)
    if by_index:
        sent = blocks.index.join(state, "id").select("strip_token", F.col("id").alias(far), "x")
        return blocks.edges.join(sent, ["strip_token", far])
    return blocks.edges.join(F.broadcast(state.select(F.col("id").alias(far), "x")), far)


def commit_report(blocks: Blocks) -> DataFrame:
    """(strip_token, n_states): how many states a superstep sends to each block; their sum against V is the replication."""
    return blocks.index.groupBy("strip_token").agg(F.count("*").alias("n_states"))


def gather_local(messages: DataFrame, near: str, combine: str | Fold, level: str) -> DataFrame:
    """Partial results per block and vertex, with the number of messages."""
    fold = FOLD[combine] if isinstance(combine, str) else combine
    return messages.groupBy(*LEVELS[level], F.col(near).alias("id")).agg(fold.inside("m").alias("partial"), F.count("*").alias("n"))


def gather_cross(partials: DataFrame, combine: str | Fold, ordered: bool = False, border: DataFrame | None = None) -> DataFrame:
    """Partials of a vertex folded over its blocks; ``ordered`` sums them in slice order for reproducible floats.

    Given ``border``, only its vertices take part in the fold; the others have one
    partial, which is their result.
    """
    fold = FOLD[combine] if isinstance(combine, str) else combine
    if ordered:
        kept = F.array_sort(F.collect_list(F.struct("slice_id", "partial")))
        return partials.groupBy("id").agg(F.aggregate(kept, F.lit(0.0), lambda a, s: a + s["partial"]).alias("acc"), F.sum("n").alias("n_msgs"))
    across = lambda rows: rows.groupBy("id").agg(fold.across("partial").alias("acc"), F.sum("n").alias("n_msgs"))
    if border is None:
        return across(partials)
    alone = partials.join(border, "id", "left_anti").select("id", F.col("partial").alias("acc"), F.col("n").alias("n_msgs"))
    return alone.unionByName(across(partials.join(border, "id", "left_semi")))


def gather_direct(messages: DataFrame, near: str, combine: str | Fold) -> DataFrame:
    """One fold per vertex where its strip lies: a strip holds all edges of its vertices, so nothing is left to fold across
    blocks, and edges that are partitioned by strip need no exchange."""
    fold = FOLD[combine] if isinstance(combine, str) else combine
    return messages.groupBy("strip_token", F.col(near).alias("id")).agg(fold.inside("m").alias("acc"), F.count("*").alias("n_msgs"))


def folded_states(blocks: Blocks | dict[str, Blocks], state: DataFrame, program: VertexProgram, level: str = "direct", by_index: bool | str = False, ordered: bool = False, border: bool = False) -> DataFrame:
    """(id, acc, n_msgs) of one superstep over the cubes that the program reads."""
    parts = []
    for cube in as_cubes(blocks):
        messages = scatter(cube, state, by_index).withColumn("m", program.message(F.col("x")))
        if level == "direct" and cube.unit == "strip":
            parts.append(gather_direct(messages, cube.axis, program.combine))
        else:
            at = "block" if level == "direct" else level
            parts.append(gather_cross(gather_local(messages, cube.axis, program.combine, at), program.combine, ordered, cube.border if border and at == "block" else None))
    if len(parts) == 1:
        return parts[0].select("id", "acc", "n_msgs")
    both = parts[0].select("id", "acc", "n_msgs").unionByName(parts[1].select("id", "acc", "n_msgs"))
    return both.groupBy("id").agg(program.fold.across("acc").alias("acc"), F.sum("n_msgs").alias("n_msgs"))


def superstep(blocks: Blocks | dict[str, Blocks], state: DataFrame, program: VertexProgram, level: str = "direct", by_index: bool | str = False, ordered: bool = False, border: bool = False, checked: bool = False) -> DataFrame:
    """The next state (id, x). "direct" folds in one phase where the task is a strip, else per block and then across; the other levels fold in two phases."""
    cubes = as_cubes(blocks)
    if level == "direct" and len(cubes) == 1 and cubes[0].unit == "strip" and not (program.needs_old or checked or ordered):
        # fold and new state in one stage: neither edges nor vertices leave their strip
        messages = scatter(cubes[0], state, by_index).withColumn("m", program.message(F.col("x")))
        folded = gather_direct(messages, cubes[0].axis, program.combine).hint("shuffle_hash")
        return cubes[0].home.join(folded, ["strip_token", "id"], "left").select("id", program.apply(F.lit(None), F.col("acc")).alias("x"))
    folded = folded_states(blocks, state, program, level, by_index, ordered, border)
    if checked:
        folded = reliable(folded)
        message_counts_hold(blocks, folded)
    if program.needs_old:
        return state.join(folded, "id", "left").select("id", program.apply(F.col("x"), F.col("acc")).alias("x"))
    # without the old value the plan holds the state once, so a chain of steps stays linear in size
    return cubes[0].vertices.select("id").join(folded, "id", "left").select("id", program.apply(F.lit(None), F.col("acc")).alias("x"))


def message_counts_hold(blocks: Blocks | dict[str, Blocks], folded: DataFrame) -> None:
    """Every vertex has had as many messages as it has edges in the cubes read; an error otherwise."""
    cubes = as_cubes(blocks)
    wanted = sum((F.col({"dst": "indeg", "src": "outdeg"}[c.axis]) for c in cubes), F.lit(0))
    due = cubes[0].vertices.select("id", wanted.alias("due"))
    wrong = due.join(folded, "id", "full").where(F.coalesce("due", F.lit(0)) != F.coalesce("n_msgs", F.lit(0))).limit(1).collect()
    if wrong:
        raise RuntimeError(f"vertex {wrong[0]['id']} had {wrong[0]['n_msgs']} messages, not {wrong[0]['due']}")


def push_step(out_cube: Blocks, state: DataFrame, program: VertexProgram) -> DataFrame:
    """One superstep along the out-cube: each state goes once, to the strip of its vertex; messages are made there, folded
    for each destination inside the strip, and then across strips."""
    if out_cube.axis != "src":
        raise ValueError("pushing needs strips of sources")
    messages = out_cube.edges.join(state.select(F.col("id").alias("src"), "x"), "src").withColumn("m", program.message(F.col("x")))
    partial = messages.groupBy("strip_token", F.col("dst").alias("id")).agg(program.fold.inside("m").alias("partial"), F.count("*").alias("n"))
    folded = gather_cross(partial, program.combine)
    base = state if program.needs_old else out_cube.vertices.select("id", F.lit(None).alias("x"))
    return base.join(folded, "id", "left").select("id", program.apply(F.col("x") if program.needs_old else F.lit(None), F.col("acc")).alias("x"))


def kept_state(state: DataFrame, store: str) -> DataFrame:
    """The state written to the shared folder ("disk"), or held by the executors and written back where it does not fit ("memory")."""
    if store == "disk":
        return reliable(state)
    held = state.persist(StorageLevel.MEMORY_AND_DISK)
    held.count()
    return held


def run(blocks: Blocks | dict[str, Blocks], program: VertexProgram, iters: int | None, level: str = "direct", tol: float | None = None, checkpoint_every: int = 5, start: DataFrame | None = None, ordered: bool = False, by_index: bool | str | None = None, direction: str = "pull", state_store: str = "disk", checked: bool = False) -> DataFrame:
    """State after ``iters`` supersteps, or earlier once no value moves by more than ``tol`` or, for a program that halts, none changes.

    ``checked`` holds the first superstep's messages against the degrees. In memory,
    states are still written to the shared folder every ``checkpoint_every`` steps.
    """
    cubes = as_cubes(blocks)
    state = start if start is not None else cubes[0].vertices.select("id", program.init.alias("x"))
    if by_index is None:
        by_index = iters != 0 and cubes[0].vertices.count() > WHOLE_STATE
    before = None
    for k in count(1):
        if iters is not None and k > iters:
            break
        if direction == "push":
            new = push_step(cubes[0], state, program)
        else:
            new = superstep(blocks, state, program, level, by_index, ordered, bool(by_index), checked and k == 1)
        stops = tol is not None or program.halt == "unchanged"
        if stops or state_store == "memory" or ((program.needs_old or k % checkpoint_every == 0) and k != iters):
            new = kept_state(new, "memory" if state_store == "memory" and k % checkpoint_every else "disk")
        if stops:
            pairs = new.join(state.toDF("id", "was"), "id")
            if tol is not None:
                moved = pairs.agg(F.max(F.abs(F.col("x") - F.col("was")))).first()[0]
                done = moved is None or moved <= tol
            else:
                done = pairs.where(~F.col("x").eqNullSafe(F.col("was"))).isEmpty()
        if before is not None:
            before.unpersist()
        before, state = (state if state_store == "memory" else None), new
        if stops and done:
            break
    return state


def update_edges(blocks: Blocks | dict[str, Blocks], expr: Column) -> Blocks | dict[str, Blocks]:
    """A new version of the edges with weights rewritten, in every cube alike; every edge lies in one block of each cube, so no locks."""
    if isinstance(blocks, dict):
        return {axis: update_edges(b, expr) for axis, b in blocks.items()}
    new = bucketed(blocks.edges.withColumn("weight", expr), "strip_token", blocks.tasks, ["slice_id", "strip_id", "dice_id", blocks.axis])
    return replace(blocks, edges=new, held={})


def choose_level(edges: DataFrame, cores: int, most: int = 4_000_000) -> str:
    """The coarsest unit with a block for each core and none above ``most`` edges; one pass over block counts."""
    sizes = edges.groupBy("slice_id", "strip_id", "dice_id").agg(F.count("*").alias("n")).collect()
    for level, key in (("slice", lambda r: (r.slice_id,)), ("strip", lambda r: (r.slice_id, r.strip_id))):
        total: dict = {}
        for r in sizes:
            total[key(r)] = total.get(key(r), 0) + r.n
        if len(total) >= cores and max(total.values()) <= most:
            return level
    return "dice"
