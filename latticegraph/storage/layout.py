"""A cube on disk: slices as directories, strips and dices as the sort order inside, a tag row per block."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticegraph.partition.cuts import Blocks
from latticegraph.session import bucketed, reliable
from latticegraph.storage import index

CODECS = ("gzip", "zstd", "snappy", "uncompressed")


def write_cube(blocks: Blocks, path: str, codec: str = "gzip", unit: str = "dice") -> str:
    """Edges, vertices, tags and vertex index below ``path``; the manifest comes last, so a cut-off write is no cube.

    unit: what lies together on disk, "dice", "strip" or "slice". Only slices are
    directories, so their number stays at p whatever q and r are.
    """
    order = {"dice": ["slice_id", "strip_id", "dice_id", "src"], "strip": ["slice_id", "strip_id", "src"], "slice": ["slice_id", "src"]}[unit]
    blocks.edges.sortWithinPartitions(*order).write.option("compression", codec).partitionBy("slice_id").parquet(f"{path}/edges_{'in' if blocks.axis == 'dst' else 'out'}")
    blocks.vertices.write.option("compression", codec).parquet(f"{path}/vertices")
    index.partition_tag(blocks.edges).coalesce(1).write.parquet(f"{path}/partition_tag")
    index.vertex_index(blocks.edges).repartitionByRange("id").sortWithinPartitions("id").write.parquet(f"{path}/vertex_index")
    spark = blocks.edges.sparkSession
    manifest = [(blocks.p, blocks.q, blocks.r, blocks.axis, codec, unit, blocks.unit, blocks.tasks)]
    spark.createDataFrame(manifest, "p int, q int, r int, axis string, codec string, unit string, task_unit string, tasks int").coalesce(1).write.parquet(f"{path}/manifest")
    return path


def read_cube(spark: SparkSession, path: str, keep: bool = False) -> Blocks:
    """A stored cube. With ``keep`` its edges are dealt to their tasks again, once, and supersteps do not move them; without, every step reads the files."""
    m = spark.read.parquet(f"{path}/manifest").first()
    edges = spark.read.parquet(f"{path}/edges_{'in' if m.axis == 'dst' else 'out'}")
    vertices = spark.read.parquet(f"{path}/vertices")
    if keep:
        edges = bucketed(edges.repartition(m.tasks, "strip_token"), "strip_token", m.tasks, ["strip_id", "slice_id", "dice_id", m.axis])
        vertices = reliable(vertices)
    return Blocks(vertices, edges, m.p, m.q, m.r, m.axis, m.task_unit)


class StoredCube:
    """Lookups in a stored cube: the vertex index tells the blocks, and only their files and row groups are read.

    cache_index holds the vertex index in executors' memory, if it has at most
    INDEX_MOST rows; beyond it, it is read where needed, in order of ids.
    """

    INDEX_MOST = 50_000_000
    FEW = 1_000

    def __init__(self, spark: SparkSession, path: str, cache_index: bool = False):
        self.spark, self.path = spark, path
        self.manifest = spark.read.parquet(f"{path}/manifest").first()
        self.edges = read_cube(spark, path).edges
        self.index = spark.read.parquet(f"{path}/vertex_index")
        self.cached = cache_index and self.index.limit(self.INDEX_MOST + 1).count() <= self.INDEX_MOST
        if self.cached:
            self.index = self.index.persist()

    def _few(self, ids: DataFrame) -> list | None:
        found = [r[0] for r in ids.select("id").distinct().limit(self.FEW + 1).collect()]
        return found if len(found) <= self.FEW else None

    def blocks_of(self, ids: DataFrame) -> DataFrame:
        """The blocks in which any of ``ids`` stands."""
        few = self._few(ids)
        held = self.index.where(F.col("id").isin(few)) if few is not None else self.index.join(ids, "id", "left_semi")
        return held.select(*index.KEYS).distinct()

    def edges_of(self, ids: DataFrame) -> DataFrame:
        """The edges that touch ``ids``. There are at most p q r blocks, so their numbers are known here, and the scan takes them as filters."""
        blocks = [tuple(r) for r in self.blocks_of(ids).collect()]
        some = self.edges
        for k, name in enumerate(index.KEYS):
            some = some.where(F.col(name).isin(sorted({b[k] for b in blocks})))
        if few := self._few(ids):
            return some.where(F.col("src").isin(few) | F.col("dst").isin(few))
        ends = ids.select("id").distinct()
        out = some.join(ends.toDF("src"), "src", "left_semi").select(*some.columns)
        return out.unionByName(some.join(ends.toDF("dst"), "dst", "left_semi").join(ends.toDF("src"), "src", "left_anti").select(*some.columns))

    def dice_index(self) -> DataFrame:
        """slice_id, strip_id, dice_id, path, n_edges, n_bytes: the files of each dice, and its share of their bytes by edges."""
        rows = self.edges.select(*index.KEYS, F.col("_metadata.file_path").alias("path"), F.col("_metadata.file_size").alias("size"))
        per = rows.groupBy(*index.KEYS, "path").agg(F.count("*").alias("n_edges"), F.first("size").alias("size"))
        total = per.groupBy("path").agg(F.sum("n_edges").alias("t"))
        return per.join(total, "path").select(*index.KEYS, "path", "n_edges", (F.col("size") * F.col("n_edges") / F.col("t")).cast("long").alias("n_bytes"))

    def loads(self) -> tuple[int, int]:
        """Files that one superstep opens, and blocks: at most one load per block."""
        return len(self.edges.inputFiles()), self.edges.select(*index.KEYS).distinct().count()


def read_slices(spark: SparkSession, path: str, wanted: list[int]) -> DataFrame:
    """Edges of some slices: a partition filter, so other slices are never opened."""
    return read_cube(spark, path).edges.where(F.col("slice_id").isin(wanted))


def codec_report(blocks: Blocks, base: str, codecs: tuple[str, ...] = CODECS) -> DataFrame:
    """Per codec: bytes on disk, ratio to uncompressed, seconds to write and to read all edges."""
    spark = blocks.edges.sparkSession
    rows = []
    for codec in codecs:
        began = time.time()
        blocks.edges.write.option("compression", codec).parquet(f"{base}/{codec}")
        wrote = time.time() - began
        files = spark.read.format("binaryFile").load(f"{base}/{codec}").where("path like '%.parquet'").agg(F.sum("length")).first()[0]
        began = time.time()
        spark.read.parquet(f"{base}/{codec}").agg(F.sum("weight")).collect()
        rows.append((codec, int(files), wrote, time.time() - began))
    plain = {r[0]: r[1] for r in rows}.get("uncompressed", max(r[1] for r in rows))
    return spark.createDataFrame([(c, n, n / plain, w, r) for c, n, w, r in rows], "codec string, bytes long, ratio double, write_s double, read_s double")
