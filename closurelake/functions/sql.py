"""SQL surface: scalar functions, and a table function for small relations."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

MOST_NODES = 4096


@udtf(returnType="src: bigint, dst: bigint")
class ClosureOf:
    """closure_of(TABLE(arcs)): the closure of a small relation, in one task."""

    def __init__(self):
        self.succ: dict[int, set[int]] = {}

    def eval(self, row):
        if row[0] is not None and row[1] is not None:
            self.succ.setdefault(row[0], set()).add(row[1])

    def terminate(self):
        nodes = sorted(set(self.succ).union(*self.succ.values())) if self.succ else []
        if len(nodes) > MOST_NODES:
            raise ValueError(f"{len(nodes)} nodes; use the block methods")
        for k in nodes:
            own = self.succ.get(k)
            if own:
                for s in self.succ.values():
                    if k in s:
                        s |= own
        for i, s in sorted(self.succ.items()):
            for j in sorted(s):
                yield i, j


def register(spark: SparkSession) -> None:
    spark.udtf.register("closure_of", ClosureOf)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION circular_length(i BIGINT, j BIGINT, v BIGINT) RETURNS BIGINT RETURN least(abs(i - j), v - abs(i - j))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION reach_size(list ARRAY<BIGINT>) RETURNS INT RETURN size(array_distinct(list))")
