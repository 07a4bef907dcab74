import os
import sys

import pytest
from pyspark.sql import SparkSession

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [ROOT, os.environ.get("PYTHONPATH", "")]))


@pytest.fixture(scope="session")
def spark():
    s = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    s.sparkContext.setLogLevel("ERROR")
    return s


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"


def path_points(spark, paths, first=0):
    """(traj_id, t, x, y) from {id: [(x, y), ...]}; ticks count from `first`."""
    rows = [(i, first + t, float(x), float(y)) for i, p in paths.items() for t, (x, y) in enumerate(p)]
    return spark.createDataFrame(rows, "traj_id long, t long, x double, y double")
