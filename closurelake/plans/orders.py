"""The visiting order of each method as a table, and the check of the two precedence rules.

Test-only sizes: an order has a row for each matrix element.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from closurelake.operators.layout import block_of


def _cuts(v: int, bounds: list[int]) -> list[range]:
    """Blocks of nodes 1..v; bounds are the first nodes of all blocks after the first."""
    edges = [1, *bounds, v + 1]
    return [range(a, b) for a, b in zip(edges, edges[1:], strict=False)]


def element_order(method: str, v: int, bounds: list[int] = (), bounds_pass2: list[int] | None = None) -> list[tuple[str, int, int]]:
    """(phase, row, column) in the order of visits."""
    every = range(1, v + 1)
    if method == "elementwise_column":
        return [("", i, k) for k in every for i in every]
    if method == "elementwise_row":
        return [("pass 1", i, k) for i in every for k in range(1, i)] + [("pass 2", i, k) for i in every for k in range(i + 1, v + 1)]
    out: list[tuple[str, int, int]] = []
    if method in ("column_block", "column_block_pruned"):
        for block in _cuts(v, list(bounds)):
            inside = [(i, j) for j in block for i in block]
            off = [i for i in every if i not in block]
            out += [("diagonal", i, j) for i, j in inside] + [("off-diagonal", i, j) for i in off for j in block]
            if method == "column_block_pruned":
                out += [("predecessors", i, j) for j in off for i in block]
        return out
    if method == "row_block":
        done: set[tuple[int, int]] = set()
        for rows in _cuts(v, list(bounds)):
            step = [("pass 1", i, j) for j in range(1, rows[-1] + 1) for i in rows]
            done.update((i, j) for _, i, j in step)
            out += step
        for rows in _cuts(v, list(bounds if bounds_pass2 is None else bounds_pass2)):
            out += [("pass 2", i, j) for j in range(rows[0], v + 1) for i in rows if (i, j) not in done]
        return out
    raise ValueError(method)


def matrix(order: list[tuple[str, int, int]], v: int) -> list[list[int]]:
    """When each element was visited first."""
    at: dict[tuple[int, int], int] = {}
    for n, (_, i, j) in enumerate(order, 1):
        at.setdefault((i, j), n)
    return [[at.get((i, j), 0) for j in range(1, v + 1)] for i in range(1, v + 1)]


def visit_order(spark: SparkSession, method: str, v: int, bounds: list[int] = (), bounds_pass2: list[int] | None = None) -> DataFrame:
    rows = [(n, p, i, j) for n, (p, i, j) in enumerate(element_order(method, v, bounds, bounds_pass2), 1)]
    return spark.createDataFrame(rows, "step int, phase string, i int, j int")


def arc_visits(arcs: DataFrame, method: str, bounds: list, bounds_pass2: list | None = None) -> DataFrame:
    """The order in which a method visits the elements that hold an arc: ``element_order`` without the others, from a table."""
    i, j = F.col("src"), F.col("dst")
    r, c = block_of(i, bounds), block_of(j, bounds)
    visits = lambda rows, phase, *key: rows.select(F.lit(phase).alias("phase"), i.alias("i"), j.alias("j"), F.array(*(k.cast("long") for k in key)).alias("key"))
    zero, one, two = F.lit(0), F.lit(1), F.lit(2)
    if method == "elementwise_column":
        parts = [visits(arcs, "", j, i)]
    elif method == "elementwise_row":
        parts = [visits(arcs.where(j < i), "pass 1", zero, i, j), visits(arcs.where(j > i), "pass 2", one, i, j)]
    elif method in ("column_block", "column_block_pruned"):
        parts = [visits(arcs.where(r == c), "diagonal", c, zero, j, i), visits(arcs.where(r != c), "off-diagonal", c, one, i, j)]
        if method == "column_block_pruned":
            parts.append(visits(arcs.where(r != c), "predecessors", r, two, j, i))
    elif method == "row_block":
        again = r if bounds_pass2 is None else block_of(i, bounds_pass2)
        parts = [visits(arcs.where(c <= r), "pass 1", zero, r, j, i), visits(arcs.where(c > r), "pass 2", one, again, j, i)]
    else:
        raise ValueError(method)
    every = parts[0]
    for p in parts[1:]:
        every = every.unionByName(p)
    return every.select(F.row_number().over(Window.orderBy("key")).alias("step"), "phase", F.col("i").cast("int"), F.col("j").cast("int"))


def precedence_violations(order: DataFrame) -> DataFrame:
    """Pairs of visits against a rule. Rule 1: (i, k) before (i, j) for k < j. Rule 2: (j, k) before (i, j) for k < j."""
    a = order.where("phase <> 'predecessors'").select("step", "i", "j")
    late = a.select(F.col("step").alias("late_step"), F.col("i").alias("late_i"), F.col("j").alias("late_j"))
    first = a.join(late, (F.col("i") == F.col("late_i")) & (F.col("late_j") < F.col("j")) & (F.col("late_step") > F.col("step"))).withColumn("rule", F.lit(1))
    second = a.join(late, (F.col("j") == F.col("late_i")) & (F.col("late_j") < F.col("j")) & (F.col("late_step") > F.col("step"))).withColumn("rule", F.lit(2))
    return first.unionByName(second).select("rule", "i", "j", "late_i", "late_j")
