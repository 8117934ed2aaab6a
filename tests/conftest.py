import os
import sys
from itertools import combinations

os.environ.setdefault("PYSPARK_PYTHON", sys.executable)
sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

import pytest
from pyspark.sql import SparkSession

SF = "/root/testdata/sf0.001"
#: The hand-made graph: a 4-core in a 3-core, a clique beside it, and a 2-shell that joins them.
WORKED = [p for p in combinations(range(6), 2) if p not in ((0, 1), (2, 3), (4, 5))] + [(6, 7), (7, 8), (6, 0), (6, 2), (7, 1), (7, 4), (8, 3), (8, 5)] + list(combinations(range(9, 13), 2)) + [(13, 6), (13, 9), (14, 8), (14, 10)]


@pytest.fixture(scope="session")
def spark():
    out = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "3g").getOrCreate()
    out.sparkContext.setLogLevel("ERROR")
    yield out
    out.stop()


@pytest.fixture(scope="session")
def edges_of(spark):
    def make(pairs):
        from coreforest.operators import graph

        return graph.normalise(spark.createDataFrame(list(pairs), "u long, v long")).cache()

    return make


@pytest.fixture(scope="session")
def worked(edges_of):
    return edges_of(WORKED)


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=str)
