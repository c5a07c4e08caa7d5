"""Exact top-k by inner product as a Voronoi join.

Vectors are quantised to whole numbers and lifted by one coordinate to a common
norm, so that the largest inner products are the nearest neighbours. Pivots, a
bounded sample, cut the lifted space into cells. Summaries of each cell (radii,
and the distances of the members nearest to its pivot) bound how far the k-th
neighbour of any query of a cell can be; from that follows which data vectors a
query cell can need, and only those are sent there. Queries of a cell go in
blocks of QUERY_BLOCK rows and data in blocks of DATA_BLOCK, so no task holds
more than one pair of blocks; a block pair yields at most k rows per query, and
those are merged. Nothing is approximate: bounds carry a slack for rounding that
follows the largest norm. Scores whose sums floating point cannot hold are first
bounded in floating point and then, where they may be among the k best, summed as
whole numbers of any size.

Defined results: vectors that are null, empty, or hold a null or non-finite
component, or whose squared length after scaling is beyond floating point, and rows
without id, take no part; shorter vectors count as padded
with zeros; a query's own id is no candidate; repeated query rows count once, and a
query id with different vectors asks with one of them, the least of their bytes;
repeated candidates each count; ties go to the smaller id; a score beyond a 64-bit
integer ranks by its exact value and is given as the nearest 64-bit integer; no
queries or no candidates give no rows; further columns, clashing names too, are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from latticegraph.llm.common import stored

SCALE = 64
QUERY_BLOCK = 512
DATA_BLOCK = 8192
PIVOTS_MOST = 256
#: Whole numbers up to here add up exactly in floating point.
EXACT = float(1 << 53)
ROUND = 2.0**-50
LONG = (1 << 63) - 1
#: Parts of a cell whose nearest members are found apart, so that a crowded cell is spread.
PARTS = 16
KINDS = "id long, is_query boolean, v binary, cell int, dist double, q_cell int, q_dist double"


def _lifted(v: np.ndarray, top: float) -> np.ndarray:
    return np.sqrt(np.maximum(top - np.einsum("ij,ij->i", v, v), 0.0))


def _distances(v: np.ndarray, last: np.ndarray, pivots: np.ndarray, pivot_last: np.ndarray) -> np.ndarray:
    d = np.einsum("ij,ij->i", v, v)[:, None] + (pivots * pivots).sum(1)[None, :] - 2 * v @ pivots.T
    return np.sqrt(np.maximum(d + (last[:, None] - pivot_last[None, :]) ** 2, 0.0))


def _assign(shared):
    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pivots, pivot_last, top = shared.value
        for batch in batches:
            if not batch.num_rows:
                continue
            v = np.zeros((batch.num_rows, pivots.shape[1]))
            for k, own in enumerate(batch.column(2)):
                x = own.values.to_numpy()
                v[k, : len(x)] = x
            data = _distances(v, _lifted(v, top), pivots, pivot_last)
            asks = _distances(v, np.zeros(len(v)), pivots, pivot_last)
            cell, q_cell, rows = data.argmin(1), asks.argmin(1), np.arange(len(v))
            columns = [pa.array([x.tobytes() for x in v], pa.binary()), pa.array(cell, pa.int32()), pa.array(data[rows, cell]), pa.array(q_cell, pa.int32()), pa.array(asks[rows, q_cell])]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *columns], ["id", "is_query", "v", "cell", "dist", "q_cell", "q_dist"])

    return assign


def _sortable(x: int) -> bytes | None:
    """None within a 64-bit integer; beyond it bytes in the order of the numbers."""
    return None if -LONG <= x <= LONG else (x + (1 << 1279)).to_bytes(160, "big")


def _exactly(q: np.ndarray, d: np.ndarray, k: int, own: np.ndarray, rounded: np.ndarray) -> list[tuple[int, int]]:
    """(exact score, row) of the k best rows of one query, from rounded scores of bounded error; rows come in order of id."""
    error = len(q) * ROUND * float(np.sqrt(q @ q)) * float(np.sqrt(np.einsum("ij,ij->i", d, d).max()))
    row = np.where(own, -np.inf, rounded)
    least = np.partition(row, len(row) - min(k, len(row)))[len(row) - min(k, len(row))]
    at = np.flatnonzero((row >= least - 2 * error) & ~own)
    mine = [int(x) for x in q]
    found = [(sum(a * int(b) for a, b in zip(mine, d[j], strict=True)), j) for j in at.tolist()]
    return sorted(found, key=lambda x: (-x[0], x[1]))[:k]


def _nearest(k: int, exact: bool):
    """Solves blocks of pairs; ``exact`` where floating point may not hold the sums."""

    def solve(queries: list, data: list):
        q_ids, d_ids = np.array([r[0] for r in queries]), np.array([r[0] for r in data])
        order = np.argsort(d_ids, kind="stable")
        d_ids = d_ids[order]
        q = np.stack([np.frombuffer(r[1]) for r in queries])
        d = np.stack([np.frombuffer(r[1]) for r in data])[order]
        scores = q @ d.T
        out_q, out_d, out_s, out_b = [], [], [], []
        for i, row in enumerate(scores):
            if exact:
                best = _exactly(q[i], d, k, d_ids == q_ids[i], row)
                out_q += [int(q_ids[i])] * len(best)
                out_d += [int(d_ids[j]) for _, j in best]
                out_s += [max(-LONG - 1, min(LONG, s)) for s, _ in best]
                out_b += [_sortable(s) for s, _ in best]
                continue
            row = np.where(d_ids == q_ids[i], -np.inf, row)
            n = min(k, len(row))
            least = np.partition(row, len(row) - n)[len(row) - n]
            at = np.flatnonzero((row >= least) & (row > -np.inf))
            at = at[np.argsort(-row[at], kind="stable")][:k]
            out_q += [int(q_ids[i])] * len(at)
            out_d += d_ids[at].tolist()
            out_s += [int(x) for x in row[at]]
            out_b += [None] * len(at)
        return pa.RecordBatch.from_arrays([pa.array(out_q, pa.int64()), pa.array(out_d, pa.int64()), pa.array(out_s, pa.int64()), pa.array(out_b, pa.binary())], ["query_id", "vec_id", "score", "beyond"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        queries, data, now = [], [], None
        for batch in batches:
            c = [batch.column(n).to_pylist() for n in ("g", "qb", "j", "db", "is_query", "id", "v")]
            for g, qb, j, db, asks, i, v in zip(*c, strict=True):
                if (g, qb, j, db) != now:
                    if queries and data:
                        yield solve(queries, data)
                    queries, data, now = [], [], (g, qb, j, db)
                (queries if asks else data).append((i, v))
        if queries and data:
            yield solve(queries, data)

    return run


def top_k(vectors: DataFrame, is_query, k: int = 20) -> DataFrame:
    """query_id, rank, vec_id, score: the k largest whole-number inner products of every query row."""
    spark = vectors.sparkSession
    number = F.col("embedding")
    fine = F.col("vec_id").isNotNull() & number.isNotNull() & (F.size(number) > 0)
    fine = fine & F.coalesce(F.forall(number, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))), F.lit(False))
    # from 2^53 on, a double is whole; floor() would cut it to a long
    scaled = F.transform(number, lambda x: x.cast("double") * SCALE)
    whole = F.transform(scaled, lambda x: F.when(F.abs(x) >= EXACT, x).otherwise(F.floor(x).cast("double")))
    rows = vectors.where(fine).select(F.col("vec_id").cast("long").alias("id"), F.coalesce(is_query, F.lit(False)).alias("is_query"), whole.alias("v"))
    norm = F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)
    rows = rows.where(norm < float("inf"))
    n, asked, top, width = rows.agg(F.count("*"), F.count_if("is_query"), F.max(norm), F.max(F.size("v"))).first()
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    if not n or not asked:
        return empty
    wanted = int(min(PIVOTS_MOST, max(4, -(-asked // QUERY_BLOCK))))
    share = min(1.0, 4 * wanted / n)
    sample = rows.where(F.pmod(F.xxhash64("id", F.lit(5)), F.lit(1 << 20)) < int(share * (1 << 20)) + 1).orderBy(F.xxhash64("id", F.lit(9)), "id").limit(wanted).collect()
    pivots = np.zeros((max(1, len(sample)), width))
    for i, r in enumerate(sample):
        pivots[i, : len(r.v)] = r.v
    pivot_last = _lifted(pivots, top)
    placed = stored(rows.mapInArrow(_assign(spark.sparkContext.broadcast((pivots, pivot_last, top))), KINDS))

    # summaries: at most pivots x PARTS x (k + 1) numbers reach the driver; different ids, so that a query's own rows take one place
    ids = placed.groupBy("cell", "id").agg(F.min("dist").alias("dist"))
    part = F.pmod(F.xxhash64("id", F.lit(3)), F.lit(PARTS))
    nearest = ids.select("cell", "id", "dist", F.row_number().over(Window.partitionBy("cell", part).orderBy("dist", "id")).alias("r")).where(F.col("r") <= k + 1).select("cell", "id", "dist").collect()
    sizes = {r.cell: r.n for r in placed.groupBy("cell").agg(F.count("*").alias("n")).collect()}
    reach = {r.q_cell: (r.far, r.n) for r in placed.where("is_query").groupBy("q_cell").agg(F.max("q_dist").alias("far"), F.count("*").alias("n")).collect()}
    between = _distances(pivots, pivot_last, pivots, pivot_last)
    slack = float(np.sqrt(top * ROUND * (width + 4))) + 1e-9  # a distance is the root of a difference of numbers as large as the top norm
    near_cell, near_id, near_dist = np.array([r.cell for r in nearest]), np.array([r.id for r in nearest]), np.array([r.dist for r in nearest])
    groups = []
    for g, (far, count) in sorted(reach.items()):
        upper = far + between[g][near_cell] + near_dist
        order = np.argsort(upper, kind="stable")
        upper = upper[order][np.sort(np.unique(near_id[order], return_index=True)[1])]
        bound = upper[k] if len(upper) > k else np.inf
        for j, size in sorted(sizes.items()):
            # x in cell j can be among the k nearest of a query of cell g only if its distance to pivot j lies in this band
            low, high = between[g, j] - far - bound - 8 * slack, between[g, j] + far + bound + 8 * slack
            groups.append((int(g), -(-count // QUERY_BLOCK), int(j), -(-size // DATA_BLOCK), float(low), float(high)))
    plan = F.broadcast(spark.createDataFrame(groups, "g int, qn long, j int, dn long, low double, high double"))
    # rows of one id are dealt to all blocks too, by their place in the stored files
    data = placed.withColumn("place", F.xxhash64(F.monotonically_increasing_id())).join(plan, (placed["cell"] == plan["j"]) & placed["dist"].between(plan["low"], plan["high"]))
    data = data.select("g", F.explode(F.sequence(F.lit(0).cast("long"), F.col("qn") - 1)).alias("qb"), "j", F.pmod("place", F.col("dn")).alias("db"), F.lit(False).alias("is_query"), "id", "v")
    chosen = placed.where("is_query").groupBy("id").agg(F.min(F.struct("v", "q_cell")).alias("c")).select("id", "c.v", "c.q_cell")
    asks = chosen.join(plan, chosen["q_cell"] == plan["g"])
    asks = asks.select("g", F.pmod(F.xxhash64("id", F.lit(2)), F.col("qn")).alias("qb"), "j", F.explode(F.sequence(F.lit(0).cast("long"), F.col("dn") - 1)).alias("db"), F.lit(True).alias("is_query"), "id", "v")
    pairs = data.unionByName(asks).repartition("g", "qb", "j", "db").sortWithinPartitions("g", "qb", "j", "db")
    local = pairs.mapInArrow(_nearest(k, top * width >= EXACT), "query_id long, vec_id long, score long, beyond binary")
    # a score beyond a long stands at the end of its side as a long too; there its bytes tell
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), F.desc("beyond"), "vec_id"))
    return local.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
