"""Synthetic databases of the experiments: random graphs by degree and arc length, trees and inverted trees.

``random_graph`` and ``random_tree`` make lists for the cost model; ``random_arcs`` makes a random graph of any size
as a Spark plan, from a portable integer hash.
"""

from __future__ import annotations

import math
import random

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from closurelake.runtime import shuffle_width


def random_graph(v: int, degree: float, length: float | None, seed: int, orient: str = "out") -> list[tuple[int, int]]:
    """Degree uniform in 0..2*degree; arc length a ceiled exponential (None: uniform ends), either way round the circle."""
    rng, arcs = random.Random(f"{v}/{degree}/{length}/{seed}/{orient}"), set()
    for i in range(v):
        for _ in range(rng.randint(0, round(2 * degree))):
            if length is None:
                j = rng.randrange(v)
            else:
                j = (i + rng.choice((-1, 1)) * math.ceil(rng.expovariate(1 / length))) % v
            arcs.add((i, j) if orient == "out" else (j, i))
    return sorted(arcs)


def random_tree(expanded: int, branching: float, seed: int, inverted: bool = False) -> tuple[int, list[tuple[int, int]]]:
    """Nodes numbered breadth-first until ``expanded`` of them have drawn their children; redrawn if it dies out."""
    for attempt in range(10_000):
        rng, arcs, nodes, at = random.Random(f"{expanded}/{branching}/{seed}/{attempt}"), [], 1, 0
        while at < nodes and at < expanded:
            for _ in range(rng.randint(0, round(2 * branching))):
                arcs.append((at, nodes))
                nodes += 1
            at += 1
        if at == expanded:
            return nodes, [(b, a) for a, b in arcs] if inverted else arcs
    raise ValueError("no tree of this size was found")


#: Name, nodes (trees: expanded nodes), degree, nominal arc length (None: uniform).
DATABASES = {
    "u.1": (2700, 1, None), "u.10": (230, 10, None), "h.1": (2612, 1, 1), "h.10": (390, 10, 1), "m.1": (7200, 1, 10),
    "m.10": (230, 10, 10), "t.1": (1720, 1, None), "t.10": (1200, 10, None), "it.1": (1720, 1, None), "it.10": (1200, 10, None),
}


#: Of seeds 1 to 40 (trees of branching 1: 1 to 400), the three whose numbers of arcs and of closure pairs are
#: nearest to the published ones. h.1 stays far off with all of them: its closures have some 6 thousand pairs.
SEEDS = {
    "u.1": (13, 16, 7), "u.10": (26, 32, 37), "h.1": (10, 7, 12), "h.10": (24, 30, 5), "m.1": (6, 2, 15),
    "m.10": (33, 37, 18), "t.1": (398, 114, 173), "t.10": (14, 7, 35), "it.1": (398, 114, 173), "it.10": (14, 7, 35),
}


def database(name: str, seed: int, orient: str = "out", scale: int = 1) -> tuple[int, list[tuple[int, int]]]:
    """A database of the experiments; ``orient="in"`` draws in-degrees, ``scale`` multiplies the nodes."""
    n, d, length = DATABASES[name]
    if name.startswith(("t", "it")):
        return random_tree(n * scale, d, seed, name.startswith("it"))
    return n * scale, random_graph(n * scale, d, length, seed, orient)


def _hash(*columns):
    """A portable integer hash in 0..2^31-2, the same in every SQL engine."""
    x = F.lit(12345).cast("bigint")
    for c in columns:
        x = (x * 48271 + c.cast("bigint") * 16807 + 1) % 2147483647
        x = (x * 48271 + 11) % 2147483647
    return x


def random_arcs(nodes: DataFrame, node: str, v, degree: int, length: int, seed: int = 1, law: str = "uniform", orient: str = "out") -> DataFrame:
    """Arcs of a random graph over ``nodes`` (0..v-1): degree uniform in 0..2*degree, of out- or in-arcs (``orient``).

    ``law`` of the lengths: "exponential", a ceiled exponential of mean ``length``, or "uniform" in 1..2*length-1.
    """
    n = F.col(node)
    each = nodes.select(n.alias("src"), F.explode(F.sequence(F.lit(1), F.lit(2 * degree))).alias("k")).where(F.col("k") <= _hash(F.col("src"), F.lit(seed)) % (2 * degree + 1))
    draw = _hash(F.col("src"), F.col("k"), F.lit(seed + 1))
    size = draw % (2 * length - 1) + 1 if law == "uniform" else F.ceil(-length * F.log((draw + 1) / F.lit(2147483648.0)))
    step = size * F.when(_hash(F.col("src"), F.col("k"), F.lit(seed + 2)) % 2 == 0, 1).otherwise(-1)
    ends = F.col("src"), F.pmod(F.col("src") + step, F.lit(v)).cast("bigint")
    return each.select(*(e.alias(k) for e, k in zip(ends if orient == "out" else ends[::-1], ("src", "dst"), strict=True))).distinct()


def tree_arcs(spark: SparkSession, expanded: int, branching: int, seed: int = 1, inverted: bool = False, nodes: DataFrame | None = None) -> DataFrame:
    """A random tree of any size as a plan: nodes 0, 1, ... breadth-first, the first ``expanded`` of which have 1 to
    2*branching-1 children each; the number of a child is a running sum, made range by range and not in one window.
    ``nodes``: a table (id) of these ``expanded`` nodes."""
    width = max(1, min(expanded, shuffle_width(spark)))
    source = spark.range(0, expanded, 1, width) if nodes is None else nodes
    each = source.select("id", F.floor(F.col("id") * width / expanded).alias("part"), (_hash(F.col("id"), F.lit(seed)) % (2 * branching - 1) + 1).alias("n"))
    sums = each.groupBy("part").agg(F.sum("n").alias("s"))  # a row a range
    before = sums.select("part", F.coalesce(F.sum("s").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    inside = F.sum("n").over(Window.partitionBy("part").orderBy("id")) - F.col("n")
    placed = each.join(F.broadcast(before), "part").select("id", "n", (inside + F.col("before") + 1).alias("first"))
    arcs = placed.select(F.col("id").alias("src"), F.explode(F.sequence("first", F.col("first") + F.col("n") - 1)).alias("dst"))
    return arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst")) if inverted else arcs


def sized_range(spark: SparkSession, v: int) -> DataFrame:
    return spark.range(v).select(F.col("id").alias("node"))
