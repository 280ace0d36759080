"""Selections around a closure, and closures that only need existence."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closurelake.algebra import REACH, Algebra
from closurelake.model import ClosureOptions
from closurelake.operators.components import component_labels
from closurelake.operators.direct import _prepared, _product, _row_blocks, _sum, row_block_closure
from closurelake.operators.iterative import _better, seminaive_closure
from closurelake.operators.layout import normalise
from closurelake.runtime import materialize, superseded


def closure_from(arcs: DataFrame, sources: DataFrame) -> DataFrame:
    """Pairs whose source is in ``sources`` (column src): only the cone of these sources is expanded."""
    base = materialize(normalise(arcs, "src", "dst", None, REACH), "arcs")
    known = delta = materialize(base.join(sources.select("src").distinct(), "src", "left_semi"), "known")
    o, rounds, written = ClosureOptions(), 0, []
    while delta.limit(1).count():
        written.append(delta)
        delta = materialize(_better(_sum(_product(delta, base, o), o), known, REACH), "delta")
        known, rounds = known.unionByName(delta), rounds + 1
        if rounds % 16 == 0:
            known = materialize(known, "known")
            superseded(*written)
            written = [known]
    return known


def _turned(arcs: DataFrame) -> DataFrame:
    return arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def closure_to(arcs: DataFrame, targets: DataFrame) -> DataFrame:
    """Pairs whose target is in ``targets`` (column dst)."""
    return _turned(closure_from(_turned(arcs), targets.select(F.col("dst").alias("src"))))


def reaches(arcs: DataFrame, pairs: DataFrame) -> DataFrame:
    """The given (src, dst) with ``reachable``."""
    found = closure_from(arcs, pairs.select("src")).withColumn("reachable", F.lit(True))
    return pairs.join(found, ["src", "dst"], "left").select("src", "dst", F.coalesce("reachable", F.lit(False)).alias("reachable"))


def closure_within(arcs: DataFrame, most, val: str = "val") -> DataFrame:
    """Shortest distances up to ``most``: partial paths beyond it are dropped in every round. Arc values must not be negative."""
    from closurelake.algebra import SHORTEST

    base = materialize(normalise(arcs, "src", "dst", val, SHORTEST).where(F.col("val") <= most), "arcs")
    if base.where("val < 0").limit(1).count():
        raise ValueError("a bound needs values that do not shrink along a path")
    o, known = ClosureOptions(algebra=SHORTEST), base
    delta = base
    while delta.limit(1).count():
        found = _sum(_product(delta, base, o).where(F.col("val") <= most), o)
        before, delta = (known, delta), materialize(_better(found, known, SHORTEST), "delta")
        known = materialize(_sum(known.unionByName(delta), o), "known")
        superseded(*(x for x in before if x is not base))
    return known


def closure_hops(arcs: DataFrame, hops: int) -> DataFrame:
    """Pairs joined by at most ``hops`` arcs."""
    return seminaive_closure(arcs, limit=hops).pairs


def reflexive(pairs: DataFrame, nodes: DataFrame) -> DataFrame:
    """Pairs and every node (column node) with itself."""
    return pairs.select("src", "dst").unionByName(nodes.select(F.col("node").alias("src"), F.col("node").alias("dst"))).distinct()


def cyclic_nodes(pairs: DataFrame) -> DataFrame:
    return pairs.where("src = dst").select(F.col("src").alias("node"))


def has_cycle(pairs: DataFrame) -> bool:
    return bool(pairs.where("src = dst").limit(1).count())


def components(arcs: DataFrame) -> DataFrame:
    """(node, label) of the undirected components; label is the least node."""
    labels = component_labels(arcs, "src", "dst")
    alone = arcs.select(F.col("src").alias("node")).unionByName(arcs.select(F.col("dst").alias("node"))).where("node is not null").distinct().join(labels, "node", "left_anti")
    return labels.unionByName(alone.select("node", F.col("node").alias("label")))


def _quotient(arcs: DataFrame, options: ClosureOptions | None):
    """The row-block closure between the nodes that stand for the cycles of their block."""
    return _row_blocks(_prepared(arcs, "src", "dst", None, options or ClosureOptions())).finish()


def _strong(rel, nodes: DataFrame) -> DataFrame:
    """(node, label) from a contracted closure: two nodes that reach one another have one label, the least of all."""
    rows = rel.closed().select("src", "dst")
    turned = rows.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    both = rows.join(turned, ["src", "dst"], "left_semi").groupBy("src").agg(F.min("dst").alias("label"))
    members = rel.members()
    if members is not None:
        labelled = nodes.join(members, "node", "left").select("node", F.coalesce("rep", "node").alias("src"))
    else:
        labelled = nodes.select("node", F.col("node").alias("src"))
    return labelled.join(both, "src", "left").select("node", F.least("src", F.coalesce("label", "src")).alias("label"))


def _ends(arcs: DataFrame) -> DataFrame:
    return arcs.select(F.col("src").alias("node")).unionByName(arcs.select(F.col("dst").alias("node"))).where("node is not null").distinct()


def strong_components(arcs: DataFrame, options: ClosureOptions | None = None) -> DataFrame:
    """(node, label) of the strongly connected components; label is the least node. Rounds follow the blocks, not the paths."""
    base = materialize(normalise(arcs, "src", "dst", None, REACH), "arcs")
    return _strong(_quotient(base, options), _ends(base))


def condensed_closure(arcs: DataFrame, algebra: Algebra = REACH, options: ClosureOptions | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Reachability by strong components: (node labels, closure of the quotient, expanded pairs). Paths are lost."""
    if algebra.valued:
        raise ValueError("condensation keeps existence only")
    base = materialize(normalise(arcs, "src", "dst", None, REACH), "arcs")
    rel = _quotient(base, options)
    labels = materialize(_strong(rel, _ends(base)), "labels")
    a, b = labels.select(F.col("node").alias("src"), F.col("label").alias("a")), labels.select(F.col("node").alias("dst"), F.col("label").alias("b"))
    closed = materialize(rel.closed().select("src", "dst").join(a, "src").join(b, "dst").select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct(), "quotient-closure")
    pairs = closed.select(F.col("src").alias("a"), F.col("dst").alias("b")).join(a, "a").join(b, "b").select("src", "dst")
    return labels, closed, pairs


def reduction(arcs: DataFrame, pairs: DataFrame) -> DataFrame:
    """Arcs of an acyclic relation that no longer path implies; ``pairs`` is its closure."""
    implied = _product(arcs.select("src", "dst"), pairs, ClosureOptions()).distinct()
    return arcs.select("src", "dst").distinct().join(implied, ["src", "dst"], "left_anti")


def linear_recursion(base: DataFrame, step: DataFrame, pre: Callable[[DataFrame], DataFrame] | None = None, post: Callable[[DataFrame], DataFrame] | None = None, options: ClosureOptions | None = None) -> DataFrame:
    """A linear recursion as relational algebra around a closure: base, then any number of steps.

    ``base`` (key, dst) meets ``step`` arcs (src, dst): the result has every (key, node) that base reaches.
    """
    arcs = pre(step) if pre else step
    closed = row_block_closure(arcs, options=options).pairs
    further = base.join(closed.select(F.col("src").alias("dst"), F.col("dst").alias("to")), "dst").select("key", F.col("to").alias("dst"))
    out = base.select("key", "dst").unionByName(further).distinct()
    return post(out) if post else out


def same_generation(pairs: DataFrame) -> DataFrame:
    """(ancestor, depth, nodes, same_generation_pairs) of a forest, whose closure ``pairs`` is.

    Pairs of nodes at equal depth below one ancestor are counted for each ancestor and depth, and not listed: they are the
    square of a generation.
    """
    depth = pairs.groupBy("dst").agg(F.count(F.lit(1)).alias("depth"))
    n = F.count(F.lit(1))
    return pairs.join(depth, "dst").groupBy(F.col("src").alias("ancestor"), "depth").agg(n.alias("nodes"), F.floor(n * (n - 1) / 2).cast("bigint").alias("same_generation_pairs"))


def rollup_measure(pairs: DataFrame, nodes: DataFrame, measure: str) -> DataFrame:
    """Sum of a measure over each node's descendants, each counted once: the closure is a set, not a list of walks."""
    return pairs.join(nodes.select(F.col("node").alias("dst"), measure), "dst").groupBy("src").agg(F.sum(measure).alias(measure), F.count(F.lit(1)).alias("descendants"))


def bitmap_lists(pairs: DataFrame) -> DataFrame:
    """Reachability of numeric targets as bitmaps: one binary for each source and bucket of 32768 targets."""
    return pairs.groupBy("src", F.expr("bitmap_bucket_number(dst + 1)").alias("bucket")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(dst + 1))").alias("bits"))


def reach_sizes(bitmaps: DataFrame) -> DataFrame:
    return bitmaps.groupBy("src").agg(F.sum(F.expr("bitmap_count(bits)")).alias("reach"))
