"""Headline timings: one JSON line.

Rank, product, component and build workloads on the graphs derived from
$BENCH_SF_DIR, on local[$BENCH_CPUS]. ``rank_throughput`` runs on a part graph
repeated in shifted copies, so that the edge count comes near the published small graphs;
its edges per second stand in ``edges_per_s``.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from latticegraph import cube as C  # noqa: E402
from latticegraph.algo import linear, on_blocks, rank, traverse  # noqa: E402
from latticegraph.baselines.engines import ENGINES  # noqa: E402
from latticegraph.graphs import graph  # noqa: E402
from latticegraph.partition.cuts import partition_graph  # noqa: E402
from latticegraph.session import reliable, tune  # noqa: E402

COPIES = 16


def session(cpus: int) -> SparkSession:
    shared = tempfile.mkdtemp(prefix="latticegraph-bench-")
    found = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.driver.memory", os.environ.get("BENCH_DRIVER_MEMORY", "8g"))
        .config("spark.sql.shuffle.partitions", str(cpus))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.checkpoint.dir", f"file://{shared}")
        .getOrCreate()
    )
    found.sparkContext.setLogLevel("ERROR")
    return tune(found)


def drain(df) -> None:
    df.write.format("noop").mode("overwrite").save()


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = int(os.environ.get("BENCH_CPUS", "8"))
    spark = session(cpus)
    took: dict[str, float] = {}
    rates: dict[str, float] = {}

    def timed(name, work, edges=0, iters=1):
        began = time.time()
        out = work()
        took[name] = round(time.time() - began, 3)
        if edges:
            rates[name] = round(edges * iters / took[name])
        return out

    drain(graph(spark, sf_dir, "g8"))  # warm-up
    g2 = timed("build_g2", lambda: partition_graph(C.build_cube(graph(spark, sf_dir, "g2"), weighted=False), 4, cpus, 2))
    n2 = g2.edges.count()
    timed("rank_g2_10", lambda: drain(rank.pagerank(g2, 10)), n2, 10)
    g1 = timed("build_g1", lambda: partition_graph(C.build_cube(graph(spark, sf_dir, "g1"), weighted=False), 4, cpus, 2))
    n1 = g1.edges.count()
    timed("rank_g1_5", lambda: drain(rank.pagerank(g1, 5)), n1, 5)
    made = C.GraphCube(g1.vertices, g1.edges.select("src", "dst", "label", "weight", "prob"))
    for kind in ("plain_join", "vertex_adjacency", "shard_window", "edge_stream"):
        timed(f"{kind}_g1_5", lambda kind=kind: drain(ENGINES[kind](rank.rank_program(), made, 5)), n1, 5)
    m = reliable(linear.matrix_of(g2.edges))
    x = g2.vertices.select("id", F.lit(1.0).alias("x"))
    timed("spmv_g2", lambda: drain(linear.spmv(m, x)), n2)
    timed("components_g2", lambda: drain(traverse.components(g2.edges)), n2)
    both = {"dst": g1, "src": timed("build_out_g1", lambda: partition_graph(made, 4, cpus, 2, axis="src"))}
    timed("components_blocks_g1", lambda: drain(on_blocks.components(both)), n1)
    a = reliable(linear.matrix_of(graph(spark, sf_dir, "g8")))
    timed("matmul_g8", lambda: drain(linear.matmul(a, a)))
    timed("diffusion_g8", lambda: drain(linear.diffusion_kernel(linear.laplacian(C.symmetrise(graph(spark, sf_dir, "g8"))), 1e-5, 8)))

    # comparable scale: shifted copies of g2
    shift = F.explode(F.sequence(F.lit(0), F.lit(COPIES - 1)))
    big = g2.edges.select("src", "dst", "label", "weight", "prob", shift.alias("c")).select((F.col("src") + F.col("c") * 10_000_000).alias("src"), (F.col("dst") + F.col("c") * 10_000_000).alias("dst"), "label", "weight", "prob")
    ids = g2.vertices.select("id", "key", "indeg", "outdeg", shift.alias("c")).select((F.col("id") + F.col("c") * 10_000_000).alias("id"), "key", "indeg", "outdeg")
    full = timed("build_large", lambda: partition_graph(C.GraphCube(ids, big), 1, cpus, 1))
    n = full.edges.count()
    timed("rank_throughput", lambda: drain(rank.pagerank(full, 5)), n, 5)
    timed("spmv_blocks_large", lambda: drain(on_blocks.spmv(full, full.vertices.select("id", F.lit(1.0).alias("x")))), n)
    print(json.dumps({"metric": "headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "edges_per_s": rates, "edges_large": n, "sf": sf_dir.rsplit("sf", 1)[-1], "cpus": cpus}))
    spark.stop()


if __name__ == "__main__":
    main()
