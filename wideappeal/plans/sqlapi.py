"""SQL surface: functions and table functions over the temp views of a session."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from wideappeal.functions.distance import register_sql


def register(spark: SparkSession) -> None:
    """cosine_distance(array, array); greedy_pick(TABLE(SELECT pid, n, unit ...), r): a table function over one partition
    of candidates (their number is bounded by the pruned products)."""
    import numpy as np

    register_sql(spark)

    @F.udtf(returnType="pos int, pid long, gain double")
    class GreedyPick:
        def __init__(self):
            self.rows, self.r = [], 0

        def eval(self, row, r: int):
            self.rows.append((row["pid"], list(row["unit"])))
            self.r = r

        def terminate(self):
            if not self.rows:
                return
            self.rows.sort()
            ids = np.array([p for p, _ in self.rows], np.int64)
            u = np.array([v for _, v in self.rows], np.float64)
            from wideappeal.functions.kernel import greedy

            for i, (at, gain) in enumerate(greedy(u, ids, self.r)):
                yield i + 1, int(ids[at]), float(gain)

    spark.udtf.register("greedy_pick", GreedyPick)
