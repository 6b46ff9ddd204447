"""The SQL surface: distance functions, an Arrow assignment function, a trimmed sum and a table function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.distance import block
from ..operators.search import Weighted, discarding_search
from ..operators.search import taken as far_copies


def register(spark: SparkSession) -> None:
    """sqd(a, b), dist(a, b), trimmed_sum(d2, weight, z) and trim_cluster(TABLE(...), k, z)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION sqd(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, v) -> s + v)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dist(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, v) -> s + v))")
    spark.udf.register("trimmed_sum", trimmed_sum)
    spark.udtf.register("trim_cluster", TrimCluster)


@F.pandas_udf(T.DoubleType())
def trimmed_sum(d2: pd.Series, weight: pd.Series, z: pd.Series) -> float:
    """Sum of squares of a group without its z farthest copies."""
    order = np.argsort(-d2.to_numpy(), kind="stable")
    d, w = d2.to_numpy()[order], weight.to_numpy()[order]
    return float(((w - far_copies(d, w, float(z.iloc[0]))) * d).sum())


def block_assign(coords: np.ndarray):
    """A scalar pandas function: index of the nearest of fixed centres."""

    @F.pandas_udf(T.IntegerType())
    def assign(features: pd.Series) -> pd.Series:
        return pd.Series(block(np.array(features.tolist(), float), coords).argmin(axis=1).astype("int32"))

    return assign


@F.udtf(returnType=T.StructType([T.StructField("point_id", T.LongType()), T.StructField("is_centre", T.BooleanType()), T.StructField("discarded", T.DoubleType())]))
class TrimCluster:
    """Table function for small tables: the search on all rows of one partition."""

    def __init__(self):
        self.rows, self.k, self.z = [], None, None

    def eval(self, row, k: int, z: int):
        self.rows.append((row["point_id"], list(row["features"])))
        self.k, self.z = k, z

    def terminate(self):
        if self.rows:
            p = Weighted(np.array([r[0] for r in self.rows]), np.array([r[1] for r in self.rows], float), np.ones(len(self.rows)))
            got = discarding_search(p, self.k, self.z, scope="overall")
            centres = set(got.centre_ids.tolist())
            for i in p.ids.tolist():
                if i in centres or i in got.discarded:
                    yield i, i in centres, got.discarded.get(i, 0.0)
