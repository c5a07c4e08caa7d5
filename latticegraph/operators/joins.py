"""Joins that plain equality does not give: ranges, as-of, intervals, salted keys."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Tasks over which ``looked_up`` spreads the rows of one key.
PARTS = 64


def range_join(left: DataFrame, value: str, parts: DataFrame, lo: str = "lo", hi: str = "hi", most: int = 10_000) -> DataFrame:
    """Rows of ``left`` with the part [lo, hi) that holds their value. The parts are broadcast after their number is checked."""
    if parts.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} ranges; cut the value into buckets and join on those")
    return left.join(F.broadcast(parts), (F.col(value) >= F.col(lo)) & (F.col(value) < F.col(hi)))


def asof_join(left: DataFrame, right: DataFrame, by: str, on: str, carried: str) -> DataFrame:
    """``left`` with the last ``carried`` of ``right`` at or before its ``on``, per ``by``: one union and one window, no pairs."""
    names = left.columns
    a = left.withColumn("__r", F.lit(1)).withColumn("__c", F.lit(None).cast(right.schema[carried].dataType))
    b = right.select(*[(F.col(c) if c in (by, on) else F.lit(None).cast(left.schema[c].dataType)).alias(c) for c in names], F.lit(0).alias("__r"), F.col(carried).alias("__c"))
    w = Window.partitionBy(by).orderBy(on, "__r").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b).withColumn("last", F.last("__c", ignorenulls=True).over(w)).where("__r = 1").select(*names, F.col("last").alias(carried))


def interval_join(left: DataFrame, right: DataFrame, by: str, at: Column, other: Column, seconds: int) -> DataFrame:
    """Pairs of one key whose times lie at most ``seconds`` apart; time buckets keep a key's pairs local."""
    a = left.withColumn("__b", F.floor(at / seconds))
    b = right.withColumn("__b", F.explode(F.array(F.floor(other / seconds) - 1, F.floor(other / seconds), F.floor(other / seconds) + 1)))
    return a.join(b, [by, "__b"]).where(F.abs(at - other) <= seconds).drop("__b")


def salted_join(left: DataFrame, right: DataFrame, on: str, salts: int) -> DataFrame:
    """Inner join with a hot key on the left spread over ``salts`` tasks; the right side is repeated that often."""
    a = left.withColumn("__s", F.pmod(F.xxhash64(*[F.col(c) for c in left.columns]), F.lit(salts)))
    b = right.withColumn("__s", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return a.join(b, [on, "__s"]).drop("__s")


def looked_up(rows: DataFrame, facts: DataFrame, on: str, by: str, how: str = "inner", parts: int = PARTS) -> DataFrame:
    """``rows`` (materialised: they are read twice) with the columns of ``facts``, one row per ``on``.

    Any key may hold a large share of ``rows``: the facts first go to the few
    (key, part) pairs that occur, at most ``parts`` a key, and from there to the
    rows, which are dealt out by ``by`` as well as by the key.
    """
    dealt = rows.withColumn("__part", F.pmod(F.xxhash64(by), F.lit(parts)))
    ports = dealt.select(on, "__part").distinct().join(facts, on, how)
    return dealt.join(ports, [on, "__part"], how).drop("__part")


def top_per_group(df: DataFrame, by: str, order: list, k: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(by).orderBy(*order))).where(F.col("rank") <= k)
