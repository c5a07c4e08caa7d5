"""Helpers that several text operators share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from latticegraph.session import fresh_path, give_back, reliable, shared_dir

__all__ = ["crc_of", "pieces", "reliable", "sample_by_hash", "shared_dir", "stored", "table"]

#: Rows a Python worker handles between two outputs, so that very long texts never pile up.
PIECE_ROWS = 512
PIECE_BYTES = 8 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pieces(values: list, rows: int = PIECE_ROWS, size: int = PIECE_BYTES):
    """Index ranges over ``values`` (their lengths, or None) of bounded rows and bytes; one item at least."""
    start = total = 0
    for i, v in enumerate(values):
        n = v or 0
        if i > start and (i - start >= rows or total + n > size):
            yield start, i
            start, total = i, 0
        total += n
    if start < len(values):
        yield start, len(values)


def crc_of(name: str) -> Column:
    """crc32 of an id as text; null ids count as the text ''."""
    return F.crc32(F.coalesce(F.col(name).cast("string"), F.lit("")).cast("binary"))


def sample_by_hash(df: DataFrame, key: str, n: int, by: str | None = None) -> DataFrame:
    """About ``n`` rows, for each value of ``by`` if given, chosen by a hash of ``key`` alone.

    One small count per class comes to the driver (classes are few by contract);
    the choice is a filter, so no row is shuffled and reruns choose alike.
    """
    unit = F.pmod(F.xxhash64(F.col(key).cast("string"), F.lit(7)), F.lit(1_000_003)) / 1_000_003.0
    if by is None:
        total = df.count()
        return df.where(unit < min(1.0, n / max(total, 1)))
    counts = {r[0]: r[1] for r in df.groupBy(by).count().collect()}
    keep = F.lit(False)
    for value, total in sorted(counts.items(), key=lambda x: str(x[0])):
        keep = keep | ((F.col(by) == F.lit(value)) & (unit < F.lit(min(1.0, n / max(total, 1)))))
    return df.where(keep)


def stored(df: DataFrame) -> DataFrame:
    """``df`` as Parquet in the shared checkpoint folder, so that later stages read only the columns they need. What planning and compiling took on the driver is given back."""
    path = fresh_path(df.sparkSession, "stored")
    df.write.parquet(path)
    give_back(df.sparkSession)
    return df.sparkSession.read.schema(df.schema).parquet(path)
