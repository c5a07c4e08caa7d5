"""Measures: of graphs, of runs, and of answers."""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Callable
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticegraph.cube import degrees

#: Runs over this many seconds count as not finished.
DNF_SECONDS = 36_000


def graph_stats(edges: DataFrame, directed: bool = True) -> DataFrame:
    """One row: vertices, edges, mean degree (E / V, undirected 2 E / V), largest in- and out-degree."""
    ends = degrees(edges).agg(F.count("*").alias("n_vertices"), F.max("indeg").alias("max_indeg"), F.max("outdeg").alias("max_outdeg"))
    return ends.crossJoin(edges.agg(F.count("*").alias("n_edges"))).withColumn("mean_degree", F.col("n_edges") * F.lit(1.0 if directed else 2.0) / F.col("n_vertices"))


def weight_histogram(edges: DataFrame, bins: int = 10, column: str = "prob") -> DataFrame:
    """(bin, n_edges, pct) of right-closed bins over (0, 1]; weight 1 has the last bin to itself."""
    from latticegraph.partition.slices import slice_by_width

    counted = slice_by_width(edges, bins, column=column).groupBy(F.col("slice_id").alias("bin")).agg(F.count("*").alias("n_edges"))
    total = edges.agg(F.count("*").alias("t"))
    return counted.crossJoin(total).select("bin", "n_edges", (100.0 * F.col("n_edges") / F.col("t")).alias("pct"))


@contextmanager
def stopped_after(spark: SparkSession, limit: float):
    """Jobs started inside are cancelled once ``limit`` seconds are over; yields a flag that then is set."""
    sc, group, over = spark.sparkContext, f"timed-{uuid.uuid4().hex}", threading.Event()

    def stop() -> None:
        over.set()
        sc.cancelJobGroup(group)

    clock = threading.Timer(limit, stop)
    clock.daemon = True
    sc.setJobGroup(group, "timed run", interruptOnCancel=True)
    clock.start()
    try:
        yield over
    finally:
        clock.cancel()
        for name in ("spark.jobGroup.id", "spark.job.description", "spark.job.interruptOnCancel"):
            sc.setLocalProperty(name, None)


def timed(make: Callable[[], DataFrame], limit: float = DNF_SECONDS) -> tuple[float, str]:
    """Seconds to compute all rows, and "ok" or "dnf": a run over ``limit`` seconds is stopped."""
    spark = SparkSession.getActiveSession()
    began = time.time()
    with stopped_after(spark, limit) as over:
        try:
            made = make()
            if not over.is_set():
                made.write.format("noop").mode("overwrite").save()
        except Exception:
            if not over.is_set():
                raise
    return time.time() - began, "dnf" if over.is_set() else "ok"


class Meter:
    """CPU, memory, read and write of the jobs since it was made, from the status store that every session keeps.

    Stages are summed from the newest back to the first one after the start. Memory
    is the heap in use of the driver's JVM, which in local mode holds the executors;
    on a cluster the executors' own peaks are read instead.
    """

    FIELDS = ("executorCpuTime", "inputBytes", "outputBytes", "shuffleReadBytes", "shuffleWriteBytes")

    def __init__(self, spark: SparkSession):
        self.sc, self.jvm = spark.sparkContext, spark._jvm
        self.store = self.sc._jsc.sc().statusStore()
        stages = self._stages()
        self.first = stages.apply(0).stageId() if stages.size() else -1
        self.began, self.peak = time.time(), 0

    def _stages(self):
        none = self.jvm.java.util.ArrayList()
        return self.store.stageList(none, False, False, self.sc._gateway.new_array(self.jvm.double, 0), none)

    def read(self) -> dict[str, float]:
        """seconds, cpu_s, cpu_share of all cores, peak_mb, and bytes so far."""
        stages, sums = self._stages(), dict.fromkeys(self.FIELDS, 0)
        for k in range(stages.size()):
            stage = stages.apply(k)
            if stage.stageId() <= self.first:
                break
            for f in self.FIELDS:
                sums[f] += getattr(stage, f)()
        heap = self.jvm.java.lang.Runtime.getRuntime()
        self.peak = max(self.peak, heap.totalMemory() - heap.freeMemory())
        if not self.sc.master.startswith("local"):
            for k in range((found := self.store.executorList(True)).size()):
                if (peaks := found.apply(k).peakMemoryMetrics()).isDefined():
                    self.peak = max(self.peak, peaks.get().getMetricValue("JVMHeapMemory"))
        seconds, cpu = time.time() - self.began, sums["executorCpuTime"] / 1e9
        return {"seconds": seconds, "cpu_s": cpu, "cpu_share": cpu / max(seconds * self.sc.defaultParallelism, 1e-9), "peak_mb": self.peak / 1e6, "read_bytes": sums["inputBytes"], "written_bytes": sums["outputBytes"], "shuffle_bytes": sums["shuffleReadBytes"] + sums["shuffleWriteBytes"]}


METERED = "seconds double, cpu_s double, cpu_share double, peak_mb double, read_bytes long, written_bytes long, shuffle_bytes long, status string"


def metered(make: Callable[[], DataFrame], limit: float = DNF_SECONDS) -> tuple:
    """The METERED columns of one run."""
    meter = Meter(SparkSession.getActiveSession())
    _, status = timed(make, limit)
    return (*meter.read().values(), status)


def timeline(make: Callable[[], DataFrame], every: float = 0.5, limit: float = DNF_SECONDS) -> list[tuple]:
    """(t, cpu_share, heap_mb, read_bytes, written_bytes, shuffle_bytes): samples of one run, the last at its end; CPU since the sample before."""
    spark = SparkSession.getActiveSession()
    meter, rows, done = Meter(spark), [], threading.Event()
    last = [0.0, 0.0]

    def look() -> None:
        meter.peak = 0
        m = meter.read()
        cpu = max(m["cpu_s"] - last[1], 0.0) / max((m["seconds"] - last[0]) * meter.sc.defaultParallelism, 1e-9)
        last[:] = [m["seconds"], m["cpu_s"]]
        rows.append((m["seconds"], cpu, m["peak_mb"], m["read_bytes"], m["written_bytes"], m["shuffle_bytes"]))

    def watch() -> None:
        while not done.wait(every):
            look()

    watcher = threading.Thread(target=watch, daemon=True)
    watcher.start()
    try:
        timed(make, limit)
    finally:
        done.set()
        watcher.join()
    look()
    return rows


def throughput(n_edges: int, iters: int, seconds: float) -> float:
    """Edges handled per second."""
    return n_edges * iters / max(seconds, 1e-9)


def phases(spark: SparkSession, blocks, path: str, step: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Seconds of load, compute and write-back of one pass, and the share that is not compute."""
    edges = spark.read.parquet(path)
    load, _ = timed(lambda: edges)
    both, _ = timed(lambda: step(edges))
    out = f"{path}-out"
    began = time.time()
    step(edges).write.mode("overwrite").parquet(out)
    whole = time.time() - began
    compute, write = max(both - load, 0.0), max(whole - both, 0.0)
    return spark.createDataFrame([(load, compute, write, (load + write) / max(load + compute + write, 1e-9))], "load_s double, compute_s double, write_s double, io_share double")


def cluster_quality(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: clusters found, purity, normalised mutual information and adjusted Rand index of (id, cluster) against (id, label)."""
    cell = found.join(truth, "id").groupBy("cluster", "label").agg(F.count("*").cast("double").alias("n"))
    cell = cell.cache()
    n = cell.agg(F.sum("n")).first()[0] or 0.0
    a = cell.groupBy("cluster").agg(F.sum("n").alias("a"), F.max("n").alias("top"))
    b = cell.groupBy("label").agg(F.sum("n").alias("b"))
    full = cell.join(a, "cluster").join(b, "label")
    pairs = lambda c: F.sum(F.col(c) * (F.col(c) - 1) / 2)
    mi = full.agg(F.sum(F.col("n") / n * F.log(F.col("n") * n / (F.col("a") * F.col("b"))))).first()[0] or 0.0
    ha, sa, k, purity = a.agg(-F.sum(F.col("a") / n * F.log(F.col("a") / n)), pairs("a"), F.count("*"), F.sum("top") / n).first()
    hb, sb = b.agg(-F.sum(F.col("b") / n * F.log(F.col("b") / n)), pairs("b")).first()
    sn = cell.agg(pairs("n")).first()[0] or 0.0
    cell.unpersist()
    expected = sa * sb / max(n * (n - 1) / 2, 1e-12)
    ari = (sn - expected) / max((sa + sb) / 2 - expected, 1e-12)
    nmi = mi / max(((ha or 0) * (hb or 0)) ** 0.5, 1e-12) if ha and hb else 0.0
    return found.sparkSession.createDataFrame([(int(k), float(purity), float(nmi), float(ari))], "n_clusters int, purity double, nmi double, ari double")


def multilabel_f1(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: micro precision, recall and F1, and macro F1, of (id, tag) pairs."""
    joined = found.select("id", "tag", F.lit(1).alias("f")).join(truth.select("id", "tag", F.lit(1).alias("t")), ["id", "tag"], "full").fillna(0, ["f", "t"])
    per = joined.groupBy("tag").agg(F.sum(F.col("f") * F.col("t")).alias("tp"), F.sum(F.col("f")).alias("nf"), F.sum(F.col("t")).alias("nt"))
    f1 = lambda tp, a, b: F.when(a + b > 0, 2.0 * tp / (a + b)).otherwise(0.0)
    return per.agg(
        (F.sum("tp") / F.greatest(F.sum("nf"), F.lit(1))).alias("precision"),
        (F.sum("tp") / F.greatest(F.sum("nt"), F.lit(1))).alias("recall"),
        f1(F.sum("tp"), F.sum("nf"), F.sum("nt")).alias("micro_f1"),
        F.avg(f1(F.col("tp"), F.col("nf"), F.col("nt"))).alias("macro_f1"),
    )


def partition_density(edges: DataFrame, found: DataFrame) -> DataFrame:
    """One row: the share of edges inside clusters."""
    ends = edges.join(found.toDF("src", "a"), "src").join(found.toDF("dst", "b"), "dst")
    return ends.agg((F.sum(F.when(F.col("a") == F.col("b"), 1).otherwise(0)) / F.count("*")).alias("density"))


def attribute_entropy(found: DataFrame, attrs: DataFrame) -> DataFrame:
    """One row: entropy of attribute values inside clusters, weighted by cluster size, averaged over attributes."""
    cell = found.join(attrs, "id").groupBy("cluster", "attr", "value").agg(F.count("*").alias("n"))
    total = cell.groupBy("cluster", "attr").agg(F.sum("n").alias("t"))
    per = cell.join(total, ["cluster", "attr"]).groupBy("cluster", "attr").agg(F.max("t").alias("t"), (-F.sum(F.col("n") / F.col("t") * F.log2(F.col("n") / F.col("t")))).alias("h"))
    return per.agg((F.sum(F.col("t") * F.col("h")) / F.sum("t")).alias("entropy"))
