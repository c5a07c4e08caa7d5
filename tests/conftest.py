import sys
from pathlib import Path

import pytest
from pyspark.sql import SparkSession

ROOT = Path(__file__).resolve().parent.parent
sys.path.insert(0, str(ROOT))
TINY = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    shared = tmp_path_factory.mktemp("shared")
    found = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.driver.memory", "3g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", f"file://{shared}")
        .getOrCreate()
    )
    found.sparkContext.setLogLevel("ERROR")
    yield found
    found.stop()


@pytest.fixture(scope="session")
def hand(spark):
    """The hand graph: eight vertices, twelve edges, one parallel pair; vertex 7 is alone."""
    rows = [(0, 1, "A", 0.5), (0, 2, "A", 0.5), (1, 2, "B", 1.0), (2, 0, "A", 0.2), (2, 4, "B", 0.3), (2, 5, "C", 0.5), (2, 5, "A", 0.5), (3, 0, "C", 1.0), (4, 5, "A", 0.4), (4, 6, "B", 0.6), (5, 4, "C", 0.1), (5, 6, "A", 0.9)]
    return spark.createDataFrame(rows, "src long, dst long, label string, weight double").cache()
