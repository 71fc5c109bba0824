import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.driver.memory", "4g").config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("checkpoints"))).config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    return session


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def figure(spark):
    from edgejoin.plans.query import FIGURE_EDGES, FIGURE_LABELS
    from edgejoin.sources.graph import LabeledGraph

    v = spark.createDataFrame(list(FIGURE_LABELS.items()), "id long, label string")
    return LabeledGraph.of(v, spark.createDataFrame(list(FIGURE_EDGES), "src long, dst long")).kept()
