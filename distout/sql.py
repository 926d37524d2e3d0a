"""SQL surface: views of outliers by point set, and a table function for local detection."""

from __future__ import annotations

from pyspark.sql import SparkSession

from .operators.single_pass import detect
from .params import OutlierParams
from .plans.algorithms import PlanConfig
from .sources.points import SETS, load

#: Radius of each point set's view at about ten thousand points.
RADII = {"ev": 10.0, "or": 10.0, "li": 0.5, "li3": 1.5, "do": 2.0, "cu1": 30.0, "cu": 2.0, "su": 8.0, "pa": 2.0, "pg": 3.0, "co": 2.0, "em": 1.2}
NEIGHBOURS = 4


def params(name: str) -> OutlierParams:
    return OutlierParams(RADII[name], NEIGHBOURS)


def register(spark: SparkSession, sf_dir: str, names: list[str] | None = None, cfg: PlanConfig = PlanConfig()) -> list[str]:
    """Temporary views ``outliers_<set>``; planning runs now, detection when a view is read."""
    made = []
    for name in names or list(SETS):
        detect(load(spark, sf_dir, name), params(name), cfg).createOrReplaceTempView(f"outliers_{name}")
        made.append(f"outliers_{name}")
    return made


def register_table_function(spark: SparkSession, name: str = "distance_outliers_local") -> None:
    """``SELECT * FROM distance_outliers_local(TABLE t PARTITION BY (part_id), r, k)`` over (part_id, role, id, c0, c1):
    two-dimensional local detection of one routed part by the cell detector."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="id bigint, local_n bigint")
    class LocalOutliers:
        def __init__(self):
            self.rows, self.r, self.k = [], 1.0, 1

        def eval(self, row, r: float, k: int):
            self.r, self.k = float(r), int(k)
            self.rows.append((row["role"], row["id"], row["c0"], row["c1"]))

        def terminate(self):
            import numpy as np

            from distout.operators.kernels import cell_kernel

            self.rows.sort(key=lambda x: (x[0], x[1]))
            xs = np.array([x[2:] for x in self.rows], float).reshape(-1, 2)
            n_core = sum(x[0] == 0 for x in self.rows)
            got = cell_kernel(xs, np.ones(len(xs), np.int64), n_core, OutlierParams(self.r, self.k), exact=True)
            for i in np.flatnonzero(got.outlier):
                yield int(self.rows[i][1]), int(got.count[i])

    spark.udtf.register(name, LocalOutliers)
