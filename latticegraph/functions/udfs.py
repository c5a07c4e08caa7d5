"""User-defined functions for what Columns do not give, and the SQL surface."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@F.pandas_udf("double")
def median(values: pd.Series) -> float:
    """Grouped median."""
    return float(values.median())


@F.pandas_udf("double")
def logistic(values: pd.Series) -> pd.Series:
    return 1 / (1 + np.exp(-values.clip(-30, 30)))


@F.udtf(returnType="lo: double, hi: double, slice_id: int")
class SlicesOf:
    """The intervals of p equal slices between two weights."""

    def eval(self, p: int, lo: float, hi: float):
        for k in range(p):
            yield lo + (hi - lo) * k / p, lo + (hi - lo) * (k + 1) / p, k


def per_block(df: DataFrame, keys: list[str], k: int) -> DataFrame:
    """The k heaviest edges of every block, each block handled whole by pandas: for blocks cut to a bounded size."""

    def heaviest(rows: pd.DataFrame) -> pd.DataFrame:
        return rows.sort_values(["weight", "src", "dst"], ascending=[False, True, True]).head(k)

    return df.groupBy(*keys).applyInPandas(heaviest, df.schema)


def merge_delta(state: DataFrame, delta: DataFrame) -> DataFrame:
    """States (id, x) with changes (id, d) added: both sides of an id meet in one call."""

    def merged(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        key = (a["id"] if len(a) else b["id"]).iloc[0]
        return pd.DataFrame({"id": [key], "x": [float(a["x"].sum() + b["d"].sum())]})

    return state.groupBy("id").cogroup(delta.groupBy("id")).applyInPandas(merged, "id long, x double")


def register(spark: SparkSession, blocks=None) -> None:
    """SQL names: slices_of(p, lo, hi), median_of(x), and views of a cube's tables if one is given."""
    spark.udtf.register("slices_of", SlicesOf)
    spark.udf.register("median_of", median)
    if blocks is not None:
        from latticegraph.storage import index

        blocks.edges.createOrReplaceTempView("edges_in")
        blocks.vertices.createOrReplaceTempView("vertices")
        index.vertex_index(blocks.edges).createOrReplaceTempView("vertex_index")
        index.dice_index(blocks.edges).createOrReplaceTempView("dice_index")
        index.strip_index(blocks.edges).createOrReplaceTempView("strip_index")
        index.slice_index(blocks.edges).createOrReplaceTempView("slice_index")
        index.partition_tag(blocks.edges).createOrReplaceTempView("partition_tag")
        index.graph_head(blocks.edges).createOrReplaceTempView("graph_head")
