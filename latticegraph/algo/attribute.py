"""Clusters by structure and attributes together, after published formulations.

Every attribute value becomes a vertex; a random walk over real and value vertices
measures closeness; centres, members and attribute weights improve in turn. When
only weights change, powers of the walk matrix are updated from the change.

Where vertices are linked by what they share (``Shared``), those that share the very
same and hold the same values are as close to all others, so closeness is worked out
between such cells, as sums and products, and no pair of vertices becomes a row.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow.fs as fs
import pyarrow.parquet as pq
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from latticegraph.algo.linear import matmul
from latticegraph.operators.joins import looked_up
from latticegraph.session import compact, fresh_path, qualified, reliable

#: Sets of shared items of a block when pairs of sets are gone through, and cells of a slice of it.
SET_BLOCK = 1024
CELL_SLICE = 256
#: Sets up to which what is known of each is sent to all tasks.
SENT_SETS = 200_000


def held_values(attrs: DataFrame, weights: dict[str, float]) -> DataFrame:
    """(id, at, w): the value vertices of each vertex and what they weigh."""
    table = F.create_map(*[F.lit(x) for kv in sorted(weights.items()) for x in kv])
    return attrs.select("id", F.concat_ws("=", F.concat(F.lit("a:"), F.col("attr")), "value").alias("at"), F.element_at(table, F.col("attr")).alias("w")).where("w is not null").distinct()


def walk_matrix(edges: DataFrame, attrs: DataFrame, weights: dict[str, float]) -> DataFrame:
    """(i, j, v) of one step. ``edges`` hold both directions; ``attrs`` is (id, attr, value); structure weighs 1 per edge."""
    real = lambda c: F.concat(F.lit("v:"), F.col(c).cast("string"))
    plain = edges.where("src <> dst").select("src", "dst").distinct()
    held = held_values(attrs, weights)
    total = plain.select(F.col("src").alias("id"), F.lit(1.0).alias("w")).union(held.select("id", "w")).groupBy("id").agg(F.sum("w").alias("t"))
    size = held.groupBy("at").agg(F.count("*").alias("n"))
    out = plain.join(total.withColumnRenamed("id", "src"), "src").select(real("src").alias("i"), real("dst").alias("j"), (1 / F.col("t")).alias("v"))
    out = out.union(held.join(total, "id").select(real("id").alias("i"), F.col("at").alias("j"), (F.col("w") / F.col("t")).alias("v")))
    return out.union(held.join(size, "at").select(F.col("at").alias("i"), real("id").alias("j"), (1.0 / F.col("n")).alias("v")))


def powers(p: DataFrame, length: int) -> list[DataFrame]:
    found = [reliable(p)]
    for _ in range(length - 1):
        found.append(reliable(matmul(found[0], found[-1])))
    return found


def updated(old: list[DataFrame], p: DataFrame) -> list[DataFrame]:
    """Powers of the new matrix ``p`` from those of the old: each change is p times the last change, plus the first change times the old power."""
    p = reliable(p)
    minus = lambda m: m.withColumn("v", -F.col("v"))
    merged = lambda *ms: _sum(ms)
    first = reliable(merged(p, minus(old[0])).where(F.abs("v") > 1e-15))
    change, out = first, [p]
    for k in range(1, len(old)):
        change = reliable(merged(matmul(p, change), matmul(first, old[k - 1])).where(F.abs("v") > 1e-15))
        out.append(reliable(merged(old[k], change)))
    return out


def _sum(parts) -> DataFrame:
    out = None
    for m in parts:
        m = m.select("i", "j", "v")
        out = m if out is None else out.union(m)
    return out.groupBy("i", "j").agg(F.sum("v").alias("v"))


def closeness(found: list[DataFrame], restart: float) -> DataFrame:
    return _sum([m.withColumn("v", F.col("v") * (restart * (1 - restart) ** (k + 1))) for k, m in enumerate(found)])


def voted(assigned: DataFrame, attrs: DataFrame, centres: list[str], weights: dict[str, float]) -> dict[str, float]:
    """New weights from votes: members that share their centre's value."""
    who = assigned.select("id", "cluster", "i")
    value = attrs.select("id", "attr", "value")
    of_centre = who.join(assigned.sparkSession.createDataFrame([(c,) for c in centres], "i string"), "i").join(value, "id").select("cluster", "attr", F.col("value").alias("cv"))
    votes = {x.attr: x.n for x in value.join(who, "id").join(of_centre, ["cluster", "attr"]).where("value = cv").groupBy("attr").agg(F.count("*").alias("n")).collect()}
    total = sum(votes.values()) or 1
    return {a: 0.5 * (w + len(weights) * votes.get(a, 0) / total) for a, w in weights.items()}


def attr_cluster(edges: DataFrame, attrs: DataFrame, k: int, walk_len: int = 2, restart: float = 0.2, sigma: float = 0.05, max_rounds: int = 3, incremental: bool = True) -> tuple[DataFrame, dict[str, float], list[float]]:
    """((id, cluster, centre), attribute weights, objective of each round). Ties go to the smaller id.

    Driver data: k centres and one weight per attribute.
    """
    names = sorted(r[0] for r in attrs.select("attr").distinct().collect())
    weights = {a: 1.0 for a in names}
    found = powers(walk_matrix(edges, attrs, weights), walk_len)
    members = reliable(attrs.select("id").union(edges.select("src")).distinct().select(F.concat(F.lit("v:"), F.col("id").cast("string")).alias("i"), "id"))
    spark = edges.sparkSession
    centres: list[str] = []
    objective: list[float] = []
    assigned = None
    for _ in range(max_rounds):
        r = reliable(closeness(found, restart).join(members.select("i"), "i", "left_semi").join(members.select(F.col("i").alias("j")), "j", "left_semi").select("i", "j", "v"))
        if not centres:
            density = r.groupBy("i").agg(F.sum(1 - F.exp(-F.col("v") * F.col("v") / (2 * sigma * sigma))).alias("d"))
            centres = [x.i for x in density.select("i", F.round("d", 9).alias("d")).orderBy(F.desc("d"), "i").limit(k).collect()]
        chosen = F.broadcast(spark.createDataFrame([(c, n) for n, c in enumerate(centres)], "j string, cluster int"))
        near = members.join(r.join(chosen, "j"), "i", "left").select("i", "id", F.coalesce("cluster", F.lit(0)).alias("cluster"), F.coalesce("v", F.lit(0.0)).alias("v"))
        own = F.when(F.col("i") == F.element_at(F.array(*[F.lit(c) for c in centres]), F.col("cluster") + 1), 1).otherwise(0)
        best = Window.partitionBy("i").orderBy(F.desc("mine"), F.desc(F.round("v", 12)), "cluster")
        assigned = reliable(near.withColumn("mine", own).withColumn("k", F.row_number().over(best)).where("k = 1").select("i", "id", "cluster", "v"))
        objective.append(float(assigned.agg(F.sum("v")).first()[0] or 0.0))
        # next centres: the member whose row is nearest to the cluster's mean row
        inside = r.join(assigned.select("i", "cluster"), "i")
        size = assigned.groupBy("cluster").agg(F.count("*").alias("n"))
        mean = inside.groupBy("cluster", "j").agg(F.sum("v").alias("s")).join(size, "cluster").select("cluster", "j", (F.col("s") / F.col("n")).alias("m"))
        gap = inside.join(mean, ["cluster", "j"]).groupBy("cluster", "i").agg(F.round(F.sum(F.col("v") * F.col("v") - 2 * F.col("v") * F.col("m")), 12).alias("g"))
        ranked = gap.withColumn("k", F.row_number().over(Window.partitionBy("cluster").orderBy("g", "i"))).where("k = 1")
        new = {x.cluster: x.i for x in ranked.collect()}
        fresh = [new.get(n, c) for n, c in enumerate(centres)]
        weights = voted(assigned, attrs, fresh, weights)
        if fresh == centres:
            break
        centres = fresh
        p = walk_matrix(edges, attrs, weights)
        found = updated(found, p) if incremental else powers(p, walk_len)
    return assigned.select("id", "cluster"), weights, objective


def block_paths(first: pd.DataFrame, second: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """The weight of two-step paths between the sets of two blocks, and whether they are linked."""
    flat = lambda rows, c, kind: np.concatenate([*rows[c]]).astype(kind)
    # the second block's sets by what they are linked with
    size = second["nb"].map(len).to_numpy()
    near, mine = flat(second, "nb", np.int64), np.repeat(np.arange(len(second)), size)
    order = np.argsort(near, kind="stable")
    mine = mine[order]
    middles, start, count = np.unique(near[order], return_index=True, return_counts=True)
    names = second["s"].to_numpy(np.int64)
    through, linked = np.zeros((len(first), len(second))), np.zeros((len(first), len(second)))
    for k, (nb, nu) in enumerate(zip(first["nb"], first["nu"], strict=True)):
        if not len(nb) or not len(middles):
            continue
        at = np.minimum(np.searchsorted(middles, nb), len(middles) - 1)
        met = middles[at] == nb
        at, nu = at[met], nu[met]
        n = count[at]
        rows = np.repeat(start[at] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        through[k] = np.bincount(mine[rows], weights=np.repeat(nu, n), minlength=len(second))
        at = np.minimum(np.searchsorted(nb, names), len(nb) - 1)
        linked[k] = (nb[at] == names) & (size > 0)
    return through, linked


def block_pairs(first: pd.DataFrame, second: pd.DataFrame, same: bool, c1: float, c2: float) -> pd.DataFrame:
    """(i, j, own, v): closeness by links between members of classes of two blocks; ``own`` is that of a vertex and itself."""
    found = [pd.DataFrame({"i": np.zeros(0, np.int64), "j": np.zeros(0, np.int64), "own": np.zeros(0, bool), "v": np.zeros(0)})]
    if not len(first) or not len(second):
        return found[0]
    flat = lambda rows, c, kind: np.concatenate([*rows[c]]).astype(kind)
    sides = [(np.repeat(np.arange(len(x)), x["cell"].map(len)), flat(x, "cell", np.int64), flat(x, "n", float), flat(x, "inv", float)) for x in (first, second)]
    (of1, id1, n1, inv1), (of2, id2, _, inv2) = sides
    through, linked = block_paths(first, second)
    for lo in range(0, len(id1), CELL_SLICE):
        cut = slice(lo, lo + CELL_SLICE)
        f = of1[cut]
        link, mid = linked[f][:, of2], through[f][:, of2]
        s = c1 * link + c2 * (mid - link * (inv1[cut, None] + inv2))
        there = (link > 0) | (mid > 0)
        if same:
            k = np.arange(len(f))
            own = c2 * (mid[k, lo + k] - link[k, lo + k] * inv1[cut])
            met = own > 0
            found.append(pd.DataFrame({"i": id1[cut][met], "j": id1[cut][met], "own": True, "v": (own * inv1[cut])[met]}))
            there[k, lo + k] &= n1[cut] > 1
        r, c = np.nonzero(there)
        found.append(pd.DataFrame({"i": id1[cut][r], "j": id2[c], "own": False, "v": s[r, c] * inv1[cut][r]}))
        if not same:
            found.append(pd.DataFrame({"i": id2[c], "j": id1[cut][r], "own": False, "v": s[r, c] * inv2[c]}))
    return pd.concat(found)


def block_sums(first: pd.DataFrame, second: pd.DataFrame, same: bool, c1: float, c2: float, sigma: float | None) -> pd.DataFrame:
    """Sums over the entries between two blocks of sets, for the cells of both (of one, if they are the ``same``)."""
    if not len(first) or not len(second):
        return pd.DataFrame({"cell": np.zeros(0, np.int64), "d": np.zeros(0), "q": np.zeros(0)})
    flat = lambda rows, c, kind: np.concatenate([*rows[c]]).astype(kind)
    sides = [(np.repeat(np.arange(len(x)), x["cell"].map(len)), flat(x, "cell", np.int64), flat(x, "n", float), flat(x, "inv", float)) for x in (first, second)]
    (of1, id1, n1, inv1), (of2, id2, n2, inv2) = sides
    # the values that cells hold, one column each
    held = [[cell for ats, parts in zip(x["ats"], x["parts"], strict=True) for cell in zip(ats, parts, strict=True)] for x in (first, second)]
    code: dict[str, int] = {}
    part: list[float] = []
    for ats, parts in held[0]:
        for a, p in zip(ats, parts, strict=True):
            if a not in code:
                code[a] = len(part)
                part.append(p)
    has1, has2 = np.zeros((len(id1), len(part))), np.zeros((len(id2), len(part)))
    for has, cells in ((has1, held[0]), (has2, held[1])):
        for k, (ats, _) in enumerate(cells):
            has[k, [code[a] for a in ats if a in code]] = 1
    has1 *= np.array(part)
    through, linked = block_paths(first, second)
    d1, q1, d2, q2 = np.zeros(len(id1)), np.zeros(len(id1)), np.zeros(len(id2)), np.zeros(len(id2))
    dense = lambda v: -np.expm1(v * v / (-2 * sigma * sigma)) if sigma else 0.0 * v
    for lo in range(0, len(id1), CELL_SLICE):
        cut = slice(lo, lo + CELL_SLICE)
        f = of1[cut]
        link, mid, alike = linked[f][:, of2], through[f][:, of2], has1[cut] @ has2.T
        s = c1 * link + c2 * (mid - link * (inv1[cut, None] + inv2) + alike)
        v = s * inv1[cut, None]
        q1[cut], d1[cut] = (v * v) @ n2, dense(v) @ n2
        if same:  # a vertex meets itself once, and without a link
            k = np.arange(len(f))
            one = c2 * (mid[k, lo + k] - link[k, lo + k] * inv1[cut] + alike[k, lo + k]) * inv1[cut]
            off = v[k, lo + k]
            q1[cut] += one * one - off * off
            d1[cut] += dense(one) - dense(off)
        else:
            v = s * inv2
            q2 += n1[cut] @ (v * v)
            d2 += n1[cut] @ dense(v)
    found = pd.DataFrame({"cell": id1, "d": d1, "q": q1})
    return found if same else pd.concat([found, pd.DataFrame({"cell": id2, "d": d2, "q": q2})])


def with_links(sets: pd.DataFrame, path: str) -> pd.DataFrame:
    """``sets`` with nb and nu as the folder ``path`` has them; empty for sets without links."""
    none = np.zeros(0, np.int64), np.zeros(0)
    where, name = fs.FileSystem.from_uri(path)
    there = where.get_file_info(name).type == fs.FileType.Directory
    read = pq.read_table(name, filesystem=where, columns=["s", "nb", "nu"], partitioning=None).to_pandas() if there and len(sets) else pd.DataFrame({"s": [], "nb": [], "nu": []})
    held = {s: pair for s, *pair in zip(read["s"], read["nb"], read["nu"], strict=True)}
    found = [none if lone else held.get(s, none) for s, lone in zip(sets["s"], sets["lone"], strict=True)]
    return sets.assign(s=sets["s"].astype(np.int64), nb=[x[0] for x in found], nu=[x[1] for x in found])


class Shared:
    """The two-step walk over vertices that are linked where they share an item, without their pairs.

    ``held`` is (id, line), each row once; ``attrs`` is (id, attr, value); ids are whole numbers. Vertices with the same
    items are alike; those alike in the items that unlike ones hold too, or, without such items, in all, are a set,
    named by its least id: they have the same links. Those of a set with the same values are a cell, named likewise.
    Sets that share an item are rows (``links``), stored once. Closeness is D^-1 S, where D has the
    steps' totals and S = c1 B + c2 (B D^-1 B + A), with B the links of vertices and A the common values.
    """

    def __init__(self, held: DataFrame, attrs: DataFrame, restart: float = 0.2):
        self.attrs, self.c1, self.c2 = attrs, restart * (1 - restart), restart * (1 - restart) ** 2
        self.names = sorted(r[0] for r in attrs.select("attr").distinct().collect())
        held = held.select("id", "line").where("id is not null")
        lines = held.groupBy("id").agg(F.md5(F.to_json(F.array_sort(F.collect_set("line")))).alias("lines"))
        values = held_values(attrs, dict.fromkeys(self.names, 1.0)).where("id is not null").groupBy("id").agg(F.array_sort(F.collect_set("at")).alias("ats"))
        ids = attrs.select("id").union(held.select("id")).where("id is not null").distinct()
        known = reliable(ids.join(lines, "id", "left").join(values, "id", "left").withColumn("ats", F.coalesce("ats", F.array().cast("array<string>"))))
        alike = reliable(known.where("lines is not null").groupBy("lines").agg(F.min("id").alias("least")))
        of = reliable(held.join(alike.select(F.col("least").alias("id")), "id").select(F.col("id").alias("least"), "line"))
        wide = looked_up(of, of.groupBy("line").agg(F.count("*").alias("spread")).where("spread > 1"), "line", "least").groupBy("least").agg(F.md5(F.to_json(F.array_sort(F.collect_set("line")))).alias("wide"))
        sets = alike.join(wide, "least", "left").select("lines", "least", F.coalesce("wide", F.concat(F.lit("="), "lines")).alias("set"))
        sets = reliable(looked_up(reliable(sets), sets.groupBy("set").agg(F.min("least").alias("s")), "set", "least").select("lines", "least", "s"))
        known = looked_up(known, sets, "lines", "id", "left").select("id", "least", "s", "ats")
        known = reliable(known.withColumn("key", F.md5(F.to_json(F.struct("s", "ats")))))
        sizes = reliable(known.where("s is not null").groupBy("s").agg(F.count("*").alias("n")))
        self.n_sets = sizes.count()
        of = of.join(sizes.select(F.col("s").alias("least")), "least").select(F.col("least").alias("s"), "line")
        # a set's links lie together, so what is summed over them is summed where they are
        self.links = compact(of.join(of.withColumnRenamed("s", "m"), "line").select("s", "m").repartition("s").distinct())
        degree = self.linked_with(sizes.withColumnRenamed("s", "m")).groupBy("s").agg((F.sum("n") - 1).alias("degree"))
        cells = known.groupBy("key").agg(F.min("id").alias("cell"), F.first("s").alias("s"))
        cells = cells.join(degree, "s", "left").select("key", "cell", F.coalesce("degree", F.lit(0).cast("long")).alias("degree"))
        name = F.concat(F.lit("v:"), F.col("id").cast("string")).alias("i")
        self.vertices = reliable(looked_up(known, cells, "key", "id").select("id", name, "least", "s", "cell", "degree", "ats"))

    def linked_with(self, facts: DataFrame) -> DataFrame:
        """``links`` with the ``facts`` of m, which are sent to the links where sets are few enough."""
        return self.links.join(F.broadcast(facts) if self.n_sets <= SENT_SETS else facts, "m")

    def weigh(self, weights: dict[str, float]) -> Shared:
        """What the weights decide: each vertex's share per step, and each value's part in a pair that holds it."""
        held = held_values(self.attrs, weights)
        self.value = reliable(held.groupBy("at").agg((F.first("w") / F.count("*")).alias("part")))
        total = held.groupBy("id").agg(F.sum("w").alias("w"))
        t = F.col("degree") + F.coalesce("w", F.lit(0.0))
        self.paths = None
        self.known = reliable(self.vertices.join(total, "id", "left").select("id", "i", "least", "s", "cell", "ats", F.when(t > 0, 1 / t).otherwise(0.0).alias("inv")))
        return self

    def cells(self, apart: list[str]) -> DataFrame:
        """(cell, s, inv, n, least, base): cells once the vertices ``apart`` stand alone in theirs."""
        alone = F.col("i").isin(apart) if apart else F.lit(False)
        keyed = self.known.withColumn("base", F.col("cell")).withColumn("own", F.when(alone, F.col("i")))
        return keyed.groupBy("base", "own").agg(F.min("id").alias("cell"), F.first("s").alias("s"), F.first("inv").alias("inv"), F.count("*").alias("n"), F.min("i").alias("least"), F.first("ats").alias("ats"))

    def _linked(self, cells: DataFrame, x: DataFrame) -> DataFrame:
        """B x for the columns c of ``x`` (cell, c, x), a value for each vertex of a cell."""
        inside = x.join(cells.where("s is not null").select("cell", "s", "n"), "cell")
        sets = inside.groupBy(F.col("s").alias("m"), "c").agg(F.sum(F.col("n") * F.col("x")).alias("x"))
        near = self.linked_with(sets).groupBy("s", "c").agg(F.sum("x").alias("x"))
        full = cells.select("cell", "s").join(near, "s").select("cell", "c", "x")
        return full.union(inside.select("cell", "c", -F.col("x"))).groupBy("cell", "c").agg(F.sum("x").alias("x"))

    def product(self, cells: DataFrame, x: DataFrame) -> DataFrame:
        """S x, as ``x`` is (cell, c, x)."""
        once = reliable(self._linked(cells, x))
        twice = self._linked(cells, once.join(cells.select("cell", "inv"), "cell").select("cell", "c", (F.col("x") * F.col("inv")).alias("x")))
        held = cells.select("cell", "n", F.explode("ats").alias("at")).join(self.value, "at")
        ports = x.join(held, "cell").groupBy("at", "c").agg(F.sum(F.col("n") * F.col("x")).alias("x"))
        alike = held.join(ports, "at").select("cell", "c", (F.col("part") * F.col("x")).alias("x"))
        parts = [m.select("cell", "c", (F.col("x") * by).alias("x")) for m, by in ((once, self.c1), (twice, self.c2), (alike, self.c2))]
        return reliable(parts[0].union(parts[1]).union(parts[2]).groupBy("cell", "c").agg(F.sum("x").alias("x")))

    def middle(self) -> str:
        """The folder of (s, nb, nu) by block: the sets linked with a set, itself included, and their vertices' shares per step. Tasks read it there."""
        if self.paths is None:
            u = self.known.where("s is not null").groupBy(F.col("s").alias("m")).agg(F.sum("inv").alias("u"))
            rows = self.linked_with(u).groupBy("s").agg(F.array_sort(F.collect_list(F.struct("m", "u"))).alias("x"))
            path = fresh_path(self.attrs.sparkSession, "middle")
            rows.select("s", F.col("x.m").alias("nb"), F.col("x.u").alias("nu"), self.block("s").alias("block")).repartition("block").sortWithinPartitions("block", "s").write.partitionBy("block").parquet(path)
            self.paths = qualified(self.attrs.sparkSession, path)
        return self.paths

    @property
    def blocks(self) -> int:
        return max(1, -(-self.n_sets // SET_BLOCK))

    def block(self, s: str) -> Column:
        return F.pmod(F.xxhash64(s), F.lit(self.blocks)).cast("int")

    def _over_pairs(self, cells: DataFrame, more: list[str], work, schema: str) -> DataFrame:
        """``work`` (first, second, same) over every two blocks: sets with their cells, dealt out to the pairs, and links, read by the tasks."""
        blocks, path, held = self.blocks, self.middle(), ["cell", "n", "inv", *more]
        sets = cells.withColumn("n", F.col("n").cast("double")).groupBy("s").agg(F.collect_list(F.struct(*held)).alias("x"))
        sets = reliable(sets.select(F.coalesce("s", F.lit(-1).cast("long")).alias("s"), self.block("s").alias("block"), F.col("s").isNull().alias("lone"), *[F.col(f"x.{c}").alias(c) for c in held]))
        dealt = sets.select("*", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("o"))
        dealt = dealt.select("*", F.least("block", "o").alias("a"), F.greatest("block", "o").alias("b")).drop("o")

        def pair(key, rows):
            side = [with_links(rows[rows["block"] == k], f"{path}/block={k}") for k in key]
            return work(*side, key[0] == key[1])

        parts = min(blocks * (blocks + 1) // 2, 4 * self.attrs.sparkSession.sparkContext.defaultParallelism)
        return dealt.repartition(parts, "a", "b").groupBy("a", "b").applyInPandas(pair, schema)

    def closeness(self) -> DataFrame:
        """(i, j, v): closeness of all vertices, those linked by items as classes, those alike in a value by the value.

        A class is the vertices with the same items and total, named by its least id. Rows: v to s, a vertex's class and
        share of a step; s to s, members of two classes or two of one; s to i, a member and itself; v to h, two that hold
        the value, by it; v to a and a to v, vertices and values; a to a. Two vertices are as close as their classes and
        their common values make them.
        """
        c1, c2 = self.c1, self.c2
        text = lambda kind, c: F.concat(F.lit(kind), F.col(c).cast("string"))
        linked = self.known.where("s is not null and inv > 0")
        classes = reliable(linked.groupBy("s", "least", "inv").agg(F.min("id").alias("cell"), F.count("*").alias("n")))
        near = self._over_pairs(classes, [], lambda first, second, same: block_pairs(first, second, same, c1, c2), "i long, j long, own boolean, v double")
        near = near.select(text("s:", "i").alias("i"), F.concat(F.when(F.col("own"), "i:").otherwise("s:"), F.col("j").cast("string")).alias("j"), "v")
        key = F.concat_ws("|", F.col("least").cast("string"), F.col("inv").cast("string")).alias("key")
        member = looked_up(linked.select("i", "id", "inv", key), classes.select(key, text("s:", "cell").alias("j")), "key", "id").select("i", "j", F.col("inv").alias("v"))
        held = reliable(self.known.select("id", "i", "s", "inv", F.explode("ats").alias("at")).join(self.value, "at"))
        alike = held.select("i", F.concat(F.lit("h:"), F.substring("at", 3, 1 << 30)).alias("j"), (c2 * F.col("inv") * F.col("part")).alias("v"))
        # of a vertex's neighbours' shares, those with the value; the vertex itself is in its set's sum
        of = held.where("s is not null").groupBy(F.col("s").alias("m"), "at").agg(F.sum("inv").alias("x"), F.first("part").alias("part"))
        around = reliable(self.linked_with(of).groupBy("s", "at").agg(F.sum("x").alias("x"), F.first("part").alias("part")))
        mine = held.select("i", "at", F.lit(True).alias("has"))
        reach = linked.join(around, "s").join(mine, ["i", "at"], "left").select("i", "at", "inv", "part", F.coalesce("has", F.lit(False)).alias("has"), "x")
        lone = held.where("s is null").select("i", "at", "inv", "part", F.lit(True).alias("has"), F.lit(0.0).alias("x"))
        k = F.when(F.col("has"), c1 + c2 * (F.col("x") - F.when(F.col("lone"), 0.0).otherwise(F.col("inv")))).otherwise(c2 * F.col("x"))
        reach = reliable(reach.withColumn("lone", F.lit(False)).union(lone.withColumn("lone", F.lit(True))).select("i", "at", "inv", "part", k.alias("k")))
        to, back = reach.select("i", "at", F.col("k") * F.col("inv")), reach.select("at", "i", F.col("k") * F.col("part"))
        both = held.select("id", "at", "part", "inv").join(held.select("id", F.col("at").alias("other")), "id").groupBy("at", "other").agg((c2 * F.sum(F.col("inv") * F.col("part"))).alias("v"))
        return near.union(member).union(alike).union(to).union(back).union(both)

    def row_sums(self, sigma: float | None) -> DataFrame:
        """(cell, d, q) over each vertex's row of closeness: the sum of 1 - exp(-v^2 / (2 sigma^2)), if asked for, and that of squares.

        Blocks of sets meet in pairs, once for both directions, and entries live in a task alone.
        """
        cells = self.cells([])
        valued = cells.select("cell", F.explode("ats").alias("at")).join(self.value, "at").groupBy("cell").agg(F.array_sort(F.collect_list(F.struct("at", "part"))).alias("x"))
        cells = cells.drop("ats").join(valued, "cell", "left").withColumns({"ats": F.coalesce("x.at", F.array().cast("array<string>")), "parts": F.coalesce("x.part", F.array().cast("array<double>"))})
        c1, c2 = self.c1, self.c2
        found = self._over_pairs(cells, ["ats", "parts"], lambda first, second, same: block_sums(first, second, same, c1, c2, sigma), "cell long, d double, q double")
        return found.groupBy("cell").agg(F.sum("d").alias("d"), F.sum("q").alias("q"))


def attr_cluster_shared(held: DataFrame, attrs: DataFrame, k: int, restart: float = 0.2, sigma: float = 0.05, max_rounds: int = 3, incremental: bool = True, last_weights: bool = True) -> tuple[DataFrame, dict[str, float], list[float]]:
    """``attr_cluster`` of vertices linked where they share an item: ``held`` is (id, line), each row once; walks have two steps.

    ``incremental`` keeps the sets, their links and the degrees from round to round, as only weights change; otherwise
    all is laid out again. Weights after the last round change no cluster and may be left out (``last_weights``).
    Driver data: k centres and one weight per attribute.
    """
    spark = held.sparkSession
    walk = Shared(held, attrs, restart)
    weights = dict.fromkeys(walk.names, 1.0)
    centres: list[str] = []
    objective: list[float] = []
    assigned = None
    for turn in range(max_rounds):
        walk.weigh(weights)
        last = turn + 1 == max_rounds and not last_weights
        sums = None if centres and last else reliable(walk.row_sums(None if centres else sigma))
        if not centres:
            density = looked_up(walk.known.where("inv > 0"), sums, "cell", "id")
            centres = [x.i for x in density.select("i", F.round("d", 9).alias("d")).orderBy(F.desc("d"), "i").limit(k).collect()]
        cells = reliable(walk.cells(centres))
        chosen = F.broadcast(spark.createDataFrame([(c, n) for n, c in enumerate(centres)], "i string, c int"))
        alone = cells.join(chosen, F.col("own") == F.col("i"))
        column = walk.product(cells, alone.select("cell", "c", F.lit(1.0).alias("x"))).where("x > 0")
        close = cells.join(column, "cell", "left").join(alone.select("cell", F.col("c").alias("at")), "cell", "left")
        close = close.select("cell", F.coalesce("c", F.lit(0)).alias("cluster"), F.coalesce(F.col("x") * F.col("inv"), F.lit(0.0)).alias("v"), F.when(F.col("c") == F.col("at"), 1).otherwise(0).alias("mine"))
        best = close.groupBy("cell").agg(F.max(F.struct("mine", F.round("v", 12).alias("r"), (-F.col("cluster")).alias("c"), "v")).alias("b"))
        placed = reliable(cells.join(best.select("cell", (-F.col("b.c")).alias("cluster"), F.col("b.v").alias("v")), "cell"))
        objective.append(float(placed.agg(F.sum(F.col("v") * F.col("n"))).first()[0] or 0.0))
        part = F.concat_ws("|", F.col("base").cast("string"), "own").alias("part")
        single = walk.known.select("i", "id", F.col("cell").alias("base"), F.when(F.col("i").isin(centres), F.col("i")).alias("own")).select("i", "id", part)
        assigned = reliable(looked_up(single, placed.select(part, "cluster", "v"), "part", "id").select("i", "id", "cluster", "v"))
        if last:
            break
        # next centres: the member whose row is nearest to the cluster's mean row
        size = assigned.groupBy(F.col("cluster").alias("c")).agg(F.count("*").alias("size"))
        mean = walk.product(cells, placed.select("cell", F.col("cluster").alias("c"), F.col("inv").alias("x"))).join(size, "c").select("cell", "c", (F.col("x") / F.col("size")).alias("x"))
        met = walk.product(cells, mean).withColumnRenamed("c", "cluster")
        gap = placed.where("inv > 0").join(met, ["cell", "cluster"]).join(sums.select(F.col("cell").alias("base"), "q"), "base")
        gap = gap.select("cluster", F.struct(F.round(F.col("q") - 2 * F.col("x") * F.col("inv"), 12).alias("g"), F.col("least").alias("i")).alias("b"))
        new = {x.cluster: x.i for x in gap.groupBy("cluster").agg(F.min("b").alias("b")).select("cluster", "b.i").collect()}
        fresh = [new.get(n, c) for n, c in enumerate(centres)]
        weights = voted(assigned, attrs, fresh, weights)
        if fresh == centres:
            break
        centres = fresh
        if not incremental and turn + 1 < max_rounds:
            walk = Shared(held, attrs, restart)
    members = attrs.select("id").union(held.select("id")).distinct()
    found = assigned.select(F.col("id").alias("k"), "cluster")
    return members.join(found, F.col("id") == F.col("k"), "left").select("id", F.coalesce("cluster", F.lit(0)).alias("cluster")), weights, objective
