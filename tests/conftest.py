import os
import sys

os.environ.setdefault("OMP_NUM_THREADS", "1")
sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.abspath(__file__))))

import pytest
from pyspark.sql import SparkSession

DATA = "/root/testdata"


@pytest.fixture(scope="session")
def spark():
    s = (
        SparkSession.builder.master("local[8]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.driver.memory", "4g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s
    s.stop()


@pytest.fixture(scope="session")
def ev(spark):
    from distout.sources.points import load

    df = load(spark, f"{DATA}/sf0.01", "ev").cache()
    df.count()
    return df


def canonical(spark, rows, d=2):
    """Points from tuples; ids by position, weight 1."""
    data = [(i, *map(float, r), 1) for i, r in enumerate(rows)]
    return spark.createDataFrame(data, "id long, " + ", ".join(f"c{i} double" for i in range(d)) + ", weight long")


def brute(rows, r, k):
    """Ids of outliers by all pairs."""
    out = []
    for i, a in enumerate(rows):
        n = sum(j != i and sum((x - y) * (x - y) for x, y in zip(a, b)) <= r * r for j, b in enumerate(rows))
        if n < k:
            out.append(i)
    return out
