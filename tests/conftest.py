import sys
from pathlib import Path

import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark():
    made = (
        SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g").getOrCreate()
    )
    made.sparkContext.setLogLevel("ERROR")
    from sampled_analytics.deploy import ship_package

    ship_package(made)
    yield made
    made.stop()


@pytest.fixture(scope="session")
def small():
    return SMALL


@pytest.fixture
def engine(spark, small):
    from sampled_analytics.engine import Engine
    from sampled_analytics.sources.tables import Catalog

    return Engine(spark, Catalog(spark, small))
