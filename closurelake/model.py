"""Options and results of the closure methods."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from typing import Any

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closurelake.algebra import REACH, Algebra


@dataclass(frozen=True)
class ClosureOptions:
    algebra: Algebra = REACH
    #: number of blocks; None: from ``max_kernel_nodes`` and the number of nodes
    blocks: int | None = None
    #: first node of every block after the first, instead of an even split of the arcs
    bounds: list | None = None
    #: other bounds for the second pass of the row-block method
    bounds_pass2: list | None = None
    #: "static": the bounds as they are; "dynamic": a block whose lists outgrow ``memory_pairs`` sheds its last nodes
    partitioning: str = "static"
    memory_pairs: int | None = None
    fill: float = 0.5
    #: what becomes of a shed list's updates: "forget" or "save"
    on_discard: str = "forget"
    #: predecessor lists of the pruned method: "none" (only what later blocks need) or "full"
    reverse: str = "none"
    #: "left": each row block gathers what it needs, written once a pass; "right": each finished block updates the rest
    schedule: str = "left"
    #: "via" keeps with each value the node where its two halves meet
    witness: str | None = None
    max_kernel_nodes: int = 4096
    #: the tasks that read the arcs make fewer of them, with the same closure; for relations with many repeated or opposite arcs
    combine: bool = False
    #: joins planned in one job before the rows are written
    chain: int = 6
    #: for the iterative methods, which may count paths
    iterative: bool = False

    def __post_init__(self):
        if self.partitioning not in ("static", "dynamic") or self.on_discard not in ("forget", "save") or self.reverse not in ("none", "full") or self.schedule not in ("left", "right") or self.witness not in (None, "via"):
            raise ValueError("unknown option")
        if self.witness and not self.algebra.valued:
            raise ValueError("a witness needs a path value")
        if self.algebra.keep == "sum" and not self.iterative:
            raise ValueError("counting paths is not idempotent: use the iterative methods")


@dataclass
class ClosureResult:
    pairs: DataFrame
    rounds: int
    #: one entry a written step: method, pass, block, event, rows
    trace: list[dict[str, Any]] = field(default_factory=list)
    #: predecessor pairs (dst, src), where the method keeps them
    reverse_pairs: DataFrame | None = None
    decode: Callable[[DataFrame], DataFrame] | None = None
    #: the written tables behind ``pairs``
    held: list[Any] = field(default_factory=list)
    #: the rows between nodes that stand for others, and (node, rep) of all merged nodes, None where no node is merged
    quotient: DataFrame | None = None
    members: DataFrame | None = None
    #: the nodes of trees with their places (forest.py), None where there are none, and the rows of ``quotient`` that are not theirs
    trees: DataFrame | None = None
    beside_trees: DataFrame | None = None

    def release(self) -> None:
        """Delete the tables behind the result, which cannot be read any more; otherwise they go with the session."""
        for path in {v.path: v for v in self.held}.values():
            path.discard()
        self.held.clear()

    def reverse(self) -> DataFrame:
        if self.reverse_pairs is not None:
            return self.reverse_pairs
        return self.pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst"))

    def lists(self, chunk: int | None = 100_000) -> DataFrame:
        """Successor lists in order, cut into chunks so that no list has to fit into a row; None: whole."""
        from closurelake.operators import forest
        from closurelake.operators.contract import expanded
        from closurelake.operators.layout import chunked_lists

        if self.trees is None:
            return chunked_lists(self.pairs, "src", "dst", chunk)
        rest = chunked_lists(expanded(self.beside_trees, self.members), "src", "dst", chunk)
        return rest.unionByName(forest.lists(self.trees, chunk))
