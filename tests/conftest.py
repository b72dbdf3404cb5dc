import pytest
from pyspark.sql import SparkSession




@pytest.fixture(scope="session")
def spark():
    session = (
        SparkSession.builder.master("local[4]")
        .config("spark.sql.shuffle.partitions", "4")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.maxMetadataStringLength", "2000")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    return session


@pytest.fixture(scope="session")
def toy(spark):
    rows = [
        (9.0, 9.0, "f"), (9.0, 8.0, "m"), (11.0, 9.0, "f"), (9.0, 13.0, "f"), (11.0, 11.0, "m"), (13.0, 9.0, "m"),
        (9.0, 11.0, "m"), (13.0, 15.0, "f"), (17.0, 17.0, "f"), (18.0, 18.0, "m"), (None, 5.0, "f"),
    ]
    return spark.createDataFrame(rows, "x double, y double, s string")
