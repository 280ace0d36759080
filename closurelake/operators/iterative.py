"""Iterative closure methods: a join repeated until nothing new appears. Rounds grow with path length."""

from __future__ import annotations

import contextlib

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from closurelake.algebra import REACH, Algebra
from closurelake.model import ClosureOptions, ClosureResult
from closurelake.operators import forest
from closurelake.operators.direct import _kernel_nodes, _product, _sum
from closurelake.operators.layout import normalise
from closurelake.runtime import materialize, superseded


def _better(found: DataFrame, known: DataFrame, algebra: Algebra) -> DataFrame:
    """The found pairs that are new, or better than the known ones."""
    if not algebra.valued:
        return found.join(known, ["src", "dst"], "left_anti")
    old = known.select("src", "dst", F.col("val").alias("old"))
    wins = F.col("val") < F.col("old") if algebra.keep == "min" else F.col("val") > F.col("old")
    return found.join(old, ["src", "dst"], "left").where(F.col("old").isNull() | wins).select("src", "dst", "val")


def seminaive_closure(arcs: DataFrame, src: str = "src", dst: str = "dst", val: str | None = None, algebra: Algebra = REACH, side: str = "right", limit: int | None = None) -> ClosureResult:
    """Only the last round's pairs meet the arcs. ``limit``: the largest number of arcs on a path."""
    if algebra.keep == "sum":
        return _counted(arcs, src, dst, val, algebra, limit)
    o = ClosureOptions(algebra=algebra)
    base = materialize(normalise(arcs, src, dst, val, algebra), "arcs")
    known = delta = base
    rounds, trace, written = 1, [], []
    while limit is None or rounds < limit:
        found = _product(delta, base, o) if side == "right" else _product(base, delta, o)
        delta = materialize(_better(_sum(found, o), known, algebra), "delta")
        n = delta.count()
        trace.append({"event": "round", "step": rounds, "blocks": 1, "rows": n})
        if not n:
            break
        written.append(delta)
        known = known.unionByName(delta)
        if algebra.valued or rounds % 16 == 0:
            known = materialize(_sum(known, o), "known")
            superseded(*(x for x in written if x is not delta))  # the next round reads the delta once more
            written = [delta, known]
        rounds += 1
        if algebra.acyclic_only and delta.where("src = dst").limit(1).count():
            raise ValueError(f"the {algebra.name} algebra needs an acyclic relation")
    return ClosureResult(known, rounds, trace)


def _counted(arcs: DataFrame, src: str, dst: str, val: str | None, algebra: Algebra, limit: int | None) -> ClosureResult:
    """Path counts: each round has the paths of one more arc, and all rounds are summed."""
    base = materialize(normalise(arcs, src, dst, val, algebra), "arcs")
    o, rounds, level, total = ClosureOptions(algebra=algebra, iterative=True), 1, base, base
    while limit is None or rounds < limit:
        level = materialize(_sum(_product(level, base, o), o), "level")
        if not level.limit(1).count():
            break
        if level.where("src = dst").limit(1).count():
            raise ValueError("counting paths needs an acyclic relation")
        total = total.unionByName(level)
        rounds += 1
    return ClosureResult(_sum(total, o), rounds)


def naive_closure(arcs: DataFrame, src: str = "src", dst: str = "dst") -> ClosureResult:
    """All known pairs meet the arcs in every round."""
    o = ClosureOptions()
    base = known = materialize(normalise(arcs, src, dst, None, REACH), "arcs")
    n, rounds = known.count(), 1
    while True:
        after = materialize(_sum(known.unionByName(_product(known, base, o)), o), "known")
        if known is not base:
            superseded(known)
        m, known, rounds = after.count(), after, rounds + 1
        if m == n:
            return ClosureResult(known, rounds)
        n = m


def squaring_closure(arcs: DataFrame, src: str = "src", dst: str = "dst", val: str | None = None, algebra: Algebra = REACH) -> ClosureResult:
    """The known pairs meet themselves: path lengths double.

    Trees, where a relation of more nodes than a kernel takes has any, square the steps of their tour instead (forest.py): a
    pair of a deep tree would be found once for every node between its ends.
    """
    o = ClosureOptions(algebra=algebra)
    known = materialize(normalise(arcs, src, dst, val, algebra), "arcs")
    rounds, trace, trees = 0, [], None
    if known.select(F.approx_count_distinct("src")).first()[0] > _kernel_nodes(o):
        trees, known = forest.trees_apart(known, o)
    if trees is not None:
        rounds = forest.rounds(trees.count())
        trace.append({"event": "tour", "step": rounds, "blocks": 1, "rows": trees.count()})
    while True:
        rounds += 1
        found = _product(known, known, o)
        fresh = materialize(_better(_sum(found, o), known, algebra), "fresh")
        n = fresh.count()
        trace.append({"event": "round", "step": rounds, "blocks": 1, "rows": n})
        if not n:
            pairs = known if trees is None else known.unionByName(forest.pairs(trees, known.schema))
            return ClosureResult(pairs, rounds, trace, quotient=pairs, trees=trees, beside_trees=known)
        before, known = known, materialize(_sum(known.unionByName(fresh), o), "known")
        superseded(before, fresh)


def log_closure(arcs: DataFrame, src: str = "src", dst: str = "dst") -> ClosureResult:
    """Paths of exactly 2^k arcs are squared, and extend all shorter paths by one join a round."""
    o = ClosureOptions()
    power = known = materialize(normalise(arcs, src, dst, None, REACH), "arcs")
    n, rounds, trace = known.count(), 0, []
    while True:
        rounds += 1
        before = (known, power)
        power = materialize(_sum(_product(power, power, o), o), "power")
        after = materialize(_sum(known.unionByName(power).unionByName(_product(known, power, o)), o), "known")
        m = after.count()
        trace.append({"event": "round", "step": rounds, "blocks": 1, "rows": m})
        known = after
        superseded(*dict.fromkeys(before))
        if m == n:
            return ClosureResult(known, rounds, trace)
        n = m


#: levels of one SQL recursion; longer paths are taken in strides of this many arcs, then of its square, and so on
STRIDE = 64


@contextlib.contextmanager
def _unbounded(spark: SparkSession):
    """Spark's own limits on the rows and levels of a recursion, which end a query with an error, are lifted meanwhile."""
    names = ("spark.sql.cteRecursionRowLimit", "spark.sql.cteRecursionLevelLimit")
    before = {n: spark.conf.get(n, None) for n in names}
    try:
        for n in names:
            spark.conf.set(n, "-1")
        yield
    finally:
        for n, v in before.items():
            spark.conf.set(n, v) if v is not None else spark.conf.unset(n)


def sql_recursive_closure(spark: SparkSession, arcs: DataFrame, name: str = "closure_arcs") -> DataFrame:
    """Spark SQL's own recursion. It keeps no set of known pairs, so it is for acyclic relations only.

    One recursion finds the paths of at most ``STRIDE`` arcs; those of exactly that many are the arcs of the next one, which
    starts from all pairs so far. So a path of n arcs takes some STRIDE levels for each digit of n and not n levels.
    """
    arcs = arcs.where("src is not null and dst is not null").select("src", "dst")
    step = base = materialize(arcs.distinct(), "arcs")
    nodes, reach = base.select("src").distinct().count(), 1
    with _unbounded(spark):
        while True:
            base.createOrReplaceTempView(f"{name}_base")
            step.createOrReplaceTempView(name)
            walk = f"WITH RECURSIVE t(src, dst, n) AS (SELECT src, dst, 1 FROM {{}} UNION ALL SELECT t.src, a.dst, t.n + 1 FROM t JOIN {name} a ON t.dst = a.src WHERE t.n < {STRIDE}) "
            found = materialize(spark.sql(walk.format(f"{name}_base") + "SELECT DISTINCT src, dst FROM t"), "pairs")
            far = materialize(spark.sql(walk.format(name) + f"SELECT DISTINCT src, dst FROM t WHERE n = {STRIDE}"), "strides")
            superseded(base, step if step is not base else None)
            base, step, reach = found, far, reach * STRIDE
            if not step.limit(1).count():
                superseded(step)
                return base
            if reach > nodes:  # a path of as many arcs as there are sources passes a node twice
                raise ValueError("Spark SQL's recursion needs an acyclic relation")
