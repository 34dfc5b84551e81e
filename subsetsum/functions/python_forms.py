"""Slow Python forms of the sample, as references and for SQL users: a table function and an aggregate."""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf


def register_table_function(spark: SparkSession, name: str = "priority_rows") -> None:
    """``SELECT * FROM priority_rows(TABLE(t) PARTITION BY (part), k)``: t has part, id, w and q.

    It keeps k+1 rows of a partition in a heap, whatever the partition's length.
    """

    @udtf(returnType="part string, id long, w double, q double, tau double")
    class PriorityRows:
        def __init__(self):
            self.held, self.k = [], 0

        def eval(self, row, k: int):
            self.k = k
            entry = (row["q"], -row["id"], str(row["part"]), float(row["w"]))
            if len(self.held) <= k:
                heapq.heappush(self.held, entry)
            else:
                heapq.heappushpop(self.held, entry)

        def terminate(self):
            best = sorted(self.held, reverse=True)
            tau = float(best[self.k][0]) if len(best) > self.k else 0.0
            for q, negative, part, w in best[: self.k]:
                yield part, -negative, w, float(q), tau

    spark.udtf.register(name, PriorityRows)


def estimate_aggregate(k: int):
    """A pandas aggregate of (w, q): the estimate of a group, which it holds in memory."""

    @pandas_udf("double")
    def estimated(w: pd.Series, q: pd.Series) -> float:
        order = q.sort_values(ascending=False).index
        tau = q[order[k]] if len(order) > k else 0.0
        return float(w[order[:k]].clip(lower=tau).sum())

    return estimated
