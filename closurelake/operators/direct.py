"""Direct closure methods in blocks: the number of rounds depends on the number of blocks, not on path length.

The relation lives as one written table for each row block; a round rewrites only the row blocks that it changed, and a
summary of arcs by pair of blocks (at most blocks^2 numbers) tells the driver which joins would be empty. With block b's
diagonal closed as K(b), its rows become D' = D + K*D, and rows that point into the block absorb D'.

Where only existence counts, blocks contract as they close: the nodes of a cycle inside a block have one list, so from
then on one of them stands for all, as a source and as a target. A row then meets one list for each cycle and not one
for each node of it, which takes a dense closure from nodes^3 joined rows to nodes^2 a block. The pairs of the nodes
that others stand for are put back by the result's last join.

A relation of more nodes than one kernel takes is made smaller first, where blocks are not given: strong components
contract in parallel, weak components that fit a kernel are closed apart (contract.py), and so are trees, whose lists are
ranges of one tour (forest.py). The blocks take the rest; what no arc leads to absorbs their final lists at the end.

Defined cases, for every method: rows with a null end, or a null value where values count, go, with a warning that says
how many; repeated rows and parallel arcs count once, with the best value; an empty table gives an empty closure; a
node that points at itself is a pair of its own; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import contextlib
import warnings
from collections import defaultdict
from dataclasses import replace
from functools import reduce

import numpy as np
import pyarrow as pa
from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql import types as T

from closurelake.model import ClosureOptions, ClosureResult
from closurelake.operators import forest
from closurelake.operators.contract import combined, contracted, expanded, numbered, small_components, sources_apart
from closurelake.operators.kernel import close_bits, close_bits_by_rows, close_components, close_values
from closurelake.operators.layout import block_of, normalise, null_rows, spread_bounds
from closurelake.runtime import Version, materialize, scope, ship_package, shuffle_width, superseded, temporary

#: no more blocks than this at one level, however many nodes: a larger diagonal block is closed in blocks again
MOST_BLOCKS = 32
#: a matrix of values takes 64 times the room of one of bits
VALUE_NODES = 2048


class Relation:
    """The relation under closure: one written version of each row block, and arcs by pair of blocks."""

    def __init__(self, arcs: DataFrame, bounds: list, options: ClosureOptions, contracts: bool = False):
        self.spark, self.bounds, self.options, self.contracts = arcs.sparkSession, bounds, options, contracts
        self.schema = T.StructType([T.StructField(f.name, f.dataType) for f in arcs.schema])
        self.parts: dict[int, DataFrame] = {}
        self.versions: dict[int, Version] = {}
        self.summary: dict[int, dict[int, int]] = defaultdict(dict)
        #: (node, rep) of the nodes of a closed block that another node or they themselves stand for
        self.merged: dict[int, DataFrame] = {}
        #: (node, rep) of the nodes that were merged before there were blocks, and closed rows of components kept apart
        self.before: DataFrame | None = None
        self.apart: DataFrame | None = None
        #: the nodes of trees with their places in a tour
        self.trees: DataFrame | None = None
        #: the arcs of nodes that no arc leads to, until ``finish`` makes them rows
        self.sources: DataFrame | None = None
        self.finished: Version | None = None
        #: the last block whose columns a block's rows have absorbed while they were part of it
        self.done: dict[int, int] = {}
        self.trace: list[dict] = []
        self.scope = scope()
        self.put(arcs, range(len(bounds) + 1), "load", 0)
        self._count_nodes()

    def _count_nodes(self) -> None:
        """Nodes of each block; a closure adds none."""
        every = self.rows(self.blocks)
        ends = every.select(F.col("src").alias("n")).union(every.select("dst")).distinct()
        self.nodes = {r.b: r["count"] for r in ends.groupBy(self.at("n").alias("b")).count().collect()}  # a row a block

    @property
    def blocks(self) -> range:
        return range(len(self.bounds) + 1)

    def at(self, column: str):
        return block_of(F.col(column), self.bounds)

    def low(self, b: int):
        """The first node of a block after the first."""
        return F.lit(self.bounds[b - 1])

    def rows(self, blocks) -> DataFrame:
        found = [self.parts[b] for b in blocks if b in self.parts]
        return reduce(DataFrame.unionByName, found) if found else self.spark.createDataFrame([], self.schema)

    def reps(self, rows: DataFrame, columns: tuple[str, ...], blocks) -> DataFrame:
        """Rows with merged nodes of these blocks replaced by those that stand for them."""
        found = [self.merged[b] for b in blocks if b in self.merged]
        if not found:
            return rows
        names, known = rows.columns, reduce(DataFrame.unionByName, found)
        for c in columns:
            rows = rows.join(known.withColumnRenamed("node", c), c, "left").withColumn(c, F.coalesce("rep", c)).drop("rep")
        return rows.select(*names).distinct()

    def put(self, rows: DataFrame, blocks, event: str, step: int) -> None:
        """Write a new version of these row blocks; versions that no block has any more are deleted."""
        blocks = list(blocks)
        version = Version(self.spark, "rows", self.scope)
        rows.withColumn("src_block", self.at("src")).write.partitionBy("src_block").parquet(version.path)
        written = self.spark.read.schema(T.StructType([*self.schema, T.StructField("src_block", T.IntegerType())])).parquet(version.path)
        counts = written.groupBy("src_block", self.at("dst").alias("dst_block")).count().collect()  # at most blocks^2 rows
        before = set(self.versions.values())
        for b in blocks:
            self.summary[b] = {r.dst_block: r["count"] for r in counts if r.src_block == b}
            self.parts.pop(b, None)
            self.versions.pop(b, None)
            if self.summary[b]:
                self.parts[b] = self.spark.read.schema(self.schema).parquet(f"{version.path}/src_block={b}")
                self.versions[b] = version
        for old in before - set(self.versions.values()):
            old.discard()
        self.trace.append({"event": event, "step": step, "blocks": len(blocks), "rows": sum(r["count"] for r in counts)})

    def split(self, b: int, cut) -> None:
        """Block b ends before ``cut``; what stood in it from there on becomes block b + 1, to be written by the caller."""
        self.bounds = sorted([*self.bounds, cut])
        moved = lambda d: {k + (k > b): v for k, v in d.items()}
        self.parts, self.versions, self.done = moved(self.parts), moved(self.versions), moved(self.done)
        self.summary = defaultdict(dict, moved(self.summary))

    def finish(self) -> Relation:
        """What no arc leads to absorbs the final lists of the blocks."""
        if self.sources is not None:
            self.finished = Version(self.spark, "rows", self.scope)
            rows = self.reps(self.sources, ("dst",), self.blocks)
            absorb(rows, rows, self.rows(self.blocks), self.options).write.parquet(self.finished.path)
            superseded(self.sources)
            self.sources = None
            own = self.spark.read.schema(self.schema).parquet(self.finished.path)
            self.trace.append({"event": "sources", "step": len(self.blocks), "blocks": 1, "rows": own.count()})
        return self

    def beside_trees(self) -> DataFrame:
        rows = self.rows(self.blocks)
        if self.finished is not None:
            rows = rows.unionByName(self.spark.read.schema(self.schema).parquet(self.finished.path))
        return rows if self.apart is None else rows.unionByName(self.apart)

    def closed(self) -> DataFrame:
        """All rows between nodes that stand for others or for themselves."""
        rows = self.beside_trees()
        return rows if self.trees is None else rows.unionByName(forest.pairs(self.trees, self.schema))

    def members(self) -> DataFrame | None:
        """(node, rep) of all merged nodes, those that stand for others included."""
        late = reduce(DataFrame.unionByName, self.merged.values()) if self.merged else None
        if self.before is None or late is None:
            return late if self.before is None else self.before
        moved = self.before.join(late.select(F.col("node").alias("rep"), F.col("rep").alias("to")), "rep", "left").select("node", F.coalesce("to", "rep").alias("rep"))
        return moved.unionByName(late.join(self.before.select("node"), "node", "left_anti"))

    def pairs(self) -> DataFrame:
        """All pairs, those of merged nodes included."""
        return expanded(self.closed(), self.members())

    def result(self, rounds: int, reverse: DataFrame | None = None) -> ClosureResult:
        self.finish()
        held = [*self.versions.values()] + ([self.finished] if self.finished is not None else [])
        return ClosureResult(self.pairs(), rounds, self.trace, reverse, held=held, quotient=self.closed(), members=self.members(), trees=self.trees, beside_trees=self.beside_trees())


def _sum(rows: DataFrame, options: ClosureOptions) -> DataFrame:
    """Keep one row a pair: the best value, and with a witness the node that gave it."""
    a = options.algebra
    if not a.valued:
        return rows.select("src", "dst").distinct()
    if not options.witness:
        return rows.groupBy("src", "dst").agg(a.best("val").alias("val"))
    best = F.min(F.struct("val", "via")) if a.keep == "min" else F.max(F.struct("val", "via"))
    return rows.groupBy("src", "dst").agg(best.alias("b")).select("src", "dst", "b.val", "b.via")


def _product(left: DataFrame, right: DataFrame, options: ClosureOptions) -> DataFrame:
    """Paths of two halves that meet in left.dst = right.src.

    An inner join of two tables that are shuffled for it and for nothing else, so Spark splits the partitions of a hub,
    and the duplicates are dropped before and after the shuffle that follows.
    """
    a = options.algebra
    l, r = left.select(F.col("src"), F.col("dst").alias("mid"), *([F.col("val").alias("val_l")] if a.valued else [])), right.select(F.col("src").alias("mid"), F.col("dst"), *([F.col("val").alias("val_r")] if a.valued else []))
    joined = l.join(r, "mid")
    out = [F.col("src"), F.col("dst")]
    if a.valued:
        out.append(a.along(F.col("val_l"), F.col("val_r")).cast(left.schema["val"].dataType).alias("val"))
    if options.witness:
        out.append(F.col("mid").alias("via"))
    return joined.select(*out)


def absorb(rows: DataFrame, hits: DataFrame, closed: DataFrame, options: ClosureOptions) -> DataFrame:
    """rows + hits * closed."""
    return _sum(rows.unionByName(_product(hits, closed, options)), options)


def _kernel_nodes(options: ClosureOptions) -> int:
    return min(options.max_kernel_nodes, VALUE_NODES) if options.algebra.valued else options.max_kernel_nodes


def _closer(schema: T.StructType, options: ClosureOptions, by: str = "components"):
    """The closure of a table in a task, and the result's schema."""
    algebra = options.algebra
    types = {"src": schema["src"].dataType, "dst": schema["dst"].dataType}
    out = T.StructType([T.StructField(k, v) for k, v in types.items()] + ([T.StructField("val", schema["val"].dataType)] if algebra.valued else []) + ([T.StructField("via", types["src"])] if options.witness else []))

    def close(table: pa.Table) -> pa.Table:
        keys, i, j = numbered(table)
        if not algebra.valued and by == "components":
            a, b, label = close_components(len(keys), i, j)
            order = np.argsort(label, kind="stable")
            first, size = np.searchsorted(label[order], np.arange(len(keys))), np.bincount(label, minlength=len(keys))
            for _ in range(2):  # one end after the other gets all nodes of its component
                n = size[a]
                place = np.repeat(first[a] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
                a, b = np.repeat(b, n), order[place]
            return pa.table({"src": keys.take(pa.array(a)), "dst": keys.take(pa.array(b))})
        if not algebra.valued:
            a, b = (close_bits_by_rows if by == "rows" else close_bits)(len(keys), i, j)
            return pa.table({"src": keys.take(pa.array(a)), "dst": keys.take(pa.array(b))})
        kind = table.schema.field("val").type
        if pa.types.is_integer(kind):
            v = table.column("val").cast(pa.int64()).to_numpy()
        elif pa.types.is_floating(kind):
            v = table.column("val").cast(pa.float64()).to_numpy()
        else:
            v = np.array(table.column("val").to_pylist(), object)
        a, b, v, via = close_values(len(keys), i, j, v, algebra)
        got = {"src": keys.take(pa.array(a)), "dst": keys.take(pa.array(b)), "val": pa.array(v.tolist() if v.dtype == object else v, kind if v.dtype == object else None).cast(kind)}
        if options.witness:
            got["via"] = keys.take(pa.array(via, mask=via < 0))
        return pa.table(got)

    return close, out


def close_diagonal(diagonal: DataFrame, options: ClosureOptions, nodes: int, by: str = "components") -> DataFrame:
    """Closure of a relation whose nodes all lie in one block: in one task if they are few, else in blocks again.

    ``by``: how the kernel of the plain closure goes, "components", "columns" or "rows".
    """
    ship_package(diagonal.sparkSession)
    if nodes > _kernel_nodes(options):
        return row_block_closure(diagonal, "src", "dst", "val" if options.algebra.valued else None, _inner(options, nodes)).pairs
    close, out = _closer(diagonal.schema, options, by)
    return diagonal.drop("via").withColumn("all", F.lit(0)).groupBy("all").applyInArrow(close, out)


def _inner(options: ClosureOptions, nodes: int) -> ClosureOptions:
    return ClosureOptions(algebra=options.algebra, blocks=min(MOST_BLOCKS, max(2, -(-nodes // _kernel_nodes(options)))), witness=options.witness, max_kernel_nodes=options.max_kernel_nodes)


def _contracted_diagonal(rel: Relation, diagonal: DataFrame, nodes: int) -> tuple[DataFrame, DataFrame]:
    """The closure of a diagonal block between the nodes that stand for others, and (node, rep) of merged nodes."""
    options = rel.options
    ship_package(rel.spark)
    if nodes > _kernel_nodes(options):
        inner = _row_blocks(_prepared(diagonal, "src", "dst", None, _inner(options, nodes), early=False))
        merged = inner.merged.values()
        none = diagonal.select(F.col("src").alias("node"), F.col("src").alias("rep")).limit(0)
        return inner.rows(inner.blocks), materialize(reduce(DataFrame.unionByName, merged, none), "merged", own=rel.scope)
    kind = diagonal.schema["src"].dataType
    out = T.StructType([T.StructField("src", kind), T.StructField("dst", kind), T.StructField("merged", T.BooleanType())])

    def close(table: pa.Table) -> pa.Table:
        keys, i, j = numbered(table)
        a, b, label = close_components(len(keys), i, j)
        several = np.flatnonzero(np.bincount(label, minlength=len(keys))[label] > 1)
        a, b = np.concatenate([a, several]), np.concatenate([b, label[several]])
        return pa.table({"src": keys.take(pa.array(a)), "dst": keys.take(pa.array(b)), "merged": np.arange(len(a)) >= len(a) - len(several)})

    both = materialize(diagonal.withColumn("all", F.lit(0)).groupBy("all").applyInArrow(close, out), "diagonal", own=rel.scope)
    return both.where("not merged").select("src", "dst"), both.where("merged").select(F.col("src").alias("node"), F.col("dst").alias("rep"))


def _diagonal_rows(rel: Relation, b: int, rows: DataFrame) -> DataFrame:
    """D' = D + K*D of block b, where ``rows`` are its rows so far."""
    inside = rows.where(rel.at("dst") == b)
    nodes = rel.nodes.get(b, 0)
    if not rel.contracts:
        return absorb(rows, close_diagonal(inside, rel.options, nodes), rows, rel.options)
    closed, merged = _contracted_diagonal(rel, inside, nodes)
    if merged.limit(1).count():
        rel.merged[b] = merged
        rows = rel.reps(rows, ("src", "dst"), [b])
    return absorb(rows.unionByName(closed), closed, rows, rel.options)


def _prepared(arcs: DataFrame, src: str, dst: str, val: str | None, options: ClosureOptions, bounds: list | None = None, contracts: bool = True, early: bool = True) -> Relation:
    lost, value = Observation(), val if options.algebra.valued else None
    seen = arcs.observe(lost, F.count_if(null_rows(src, dst, value)).alias("n"))
    static = options.partitioning == "static" and options.bounds_pass2 is None
    plain = not options.algebra.valued and static
    if options.combine and early and contracts and plain and bounds is None and options.bounds is None and all(isinstance(arcs.schema[c].dataType, T.IntegralType) for c in (src, dst)):
        kept = seen.where(~null_rows(src, dst, value)).select(F.col(src).alias("src"), F.col(dst).alias("dst"))
        own = combined(kept, _kernel_nodes(options))
    else:
        own = materialize(normalise(seen, src, dst, val, options.algebra, bool(options.witness)), "arcs")
    dropped = 0
    with contextlib.suppress(Py4JJavaError):  # Spark has no metrics of a plan that it has found to be empty
        dropped = lost.get["n"]
    if dropped:
        warnings.warn(f"{dropped} rows with a null end or value are not part of the relation", stacklevel=3)
    if bounds is None:
        bounds = options.bounds
    before = apart = trees = sources = None
    if bounds is None:
        count = lambda: own.select(F.approx_count_distinct("src")).first()[0]
        nodes = count()
        if early and contracts and static and nodes > _kernel_nodes(options):
            if plain:
                own, before = contracted(own)
            apart, own = _components_apart(own, options)
            trees, own = forest.trees_apart(own, options)
            if plain:
                sources, own = sources_apart(own)
            nodes = count()
        blocks = options.blocks
        if blocks is None:
            blocks = min(MOST_BLOCKS, max(3, -(-nodes // _kernel_nodes(options))))
        bounds = spread_bounds(own, blocks)
    rel = Relation(own, list(bounds), options, contracts and plain)
    rel.before, rel.apart, rel.trees, rel.sources = before, apart, trees, sources
    superseded(own)
    return rel


def _components_apart(arcs: DataFrame, options: ClosureOptions) -> tuple[DataFrame | None, DataFrame]:
    """Closed rows of the weak components that fit a kernel, each closed by itself, and the arcs of all others."""
    found = small_components(arcs, _kernel_nodes(options))
    if found is None:
        return None, arcs
    labelled, rest, both = found
    close, out = _closer(arcs.schema, options)
    batch = 512 if options.algebra.valued else 2048

    def run(batches):
        """Whole components, several of them at once while they are small; the rows come sorted by component."""
        held = None
        for b in batches:
            t = pa.Table.from_batches([b])
            held = t if held is None else pa.concat_tables([held, t])
            labels = held.column("label").to_numpy(zero_copy_only=False)
            starts = np.flatnonzero(np.concatenate([[True], labels[1:] != labels[:-1]]))
            size = held.column("nodes").to_numpy()[starts]
            first = 0
            for k in range(1, len(starts)):  # the last one may go on
                if size[first : k + 1].sum() > batch or k == len(starts) - 1:
                    yield from close(held.slice(starts[first], starts[k] - starts[first])).to_batches(max_chunksize=100_000)
                    first = k
            held = held.slice(starts[first])
        if held is not None and len(held):
            yield from close(held).to_batches(max_chunksize=100_000)

    width = max(shuffle_width(arcs.sparkSession), 2 * arcs.sparkSession.sparkContext.defaultParallelism)
    width = min(width, max(1, -(-labelled.count() // 500)))  # few arcs need few tasks
    closed = labelled.drop("via").repartition(width, "label").sortWithinPartitions("label").mapInArrow(run, out)
    closed, rest = materialize(closed, "apart"), materialize(rest, "arcs")
    superseded(both, arcs)
    return closed, rest


def _cut_of(nodes: DataFrame, fraction: float):
    """A node with about this share of all nodes before it, and at least one; None if there is one node only."""
    if isinstance(nodes.schema["n"].dataType, T.NumericType):
        low, cut, high = nodes.agg(F.min("n"), F.percentile_approx("n", fraction, 10_000), F.max("n")).first()
    else:
        firsts = nodes.repartitionByRange(64, "n").groupBy(F.spark_partition_id()).agg(F.min("n").alias("n")).orderBy("n").collect()  # a row a partition
        high = nodes.agg(F.max("n")).first()[0]
        low, cut = (firsts[0].n, firsts[int(len(firsts) * fraction)].n) if firsts else (None, None)
    if low == high:
        return None
    return cut if cut > low else nodes.where(F.col("n") > F.lit(low)).agg(F.min("n")).first()[0]


def _shed(rel: Relation, b: int, rows: DataFrame, redo, moved=lambda b: None) -> DataFrame:
    """Dynamic blocks: while the closed rows of block b outgrow memory, its upper nodes go to a new block after it.

    "forget" undoes whatever has been done for the nodes that leave, a begun column included: they and the rest of the
    block go back to their version before the diagonal. "save" keeps the rows of both as they are, and marks that those
    that leave have absorbed all columns up to this block.
    """
    o = rel.options
    while o.partitioning == "dynamic" and o.memory_pairs:
        n = rows.count()
        if n <= o.memory_pairs:
            break
        cut = _cut_of(rows.select(F.col("src").alias("n")).distinct(), o.fill)
        if cut is None:
            break
        saved = rows if o.on_discard == "save" else rel.rows([b])
        rel.split(b, cut)
        rel.put(saved, (b, b + 1), "shed", b)
        if o.on_discard == "save":
            rel.done[b + 1] = b
        rel._count_nodes()
        for k in list(rel.parts):  # columns were renumbered
            if k not in (b, b + 1):
                rel.summary[k] = {r.dst_block: r["count"] for r in rel.parts[k].groupBy(rel.at("dst").alias("dst_block")).count().collect()}
        moved(b)
        rows = materialize(redo(b), "diagonal")
    return rows


def _closed_block(rel: Relation, b: int, begin, event: str, moved=lambda b: None) -> None:
    """Close the diagonal of block b, whose rows so far are ``begin(b)``, and write its rows; shed what memory cannot take."""
    with temporary(rel.spark):
        rows = _diagonal_rows(rel, b, begin(b))
        if rel.options.partitioning == "dynamic":
            rows = _shed(rel, b, materialize(rows, "diagonal"), lambda b: _diagonal_rows(rel, b, begin(b)), moved)
        rel.put(rows, [b], event, b)


def column_block_closure(arcs: DataFrame, src: str = "src", dst: str = "dst", val: str | None = None, options: ClosureOptions | None = None) -> ClosureResult:
    """Blocks of columns from left to right; every row that points into the block absorbs the block's closed rows."""
    options = options or ClosureOptions()
    rel = _prepared(arcs, src, dst, val, options)
    b = 0
    while b < len(rel.blocks):
        if rel.summary[b]:
            _closed_block(rel, b, lambda b: rel.rows([b]), "diagonal")
            _push(rel, b, [r for r in rel.blocks if r != b], "off-diagonal")
        b += 1
    return rel.result(b)


def _push(rel: Relation, b: int, others, event: str) -> None:
    """The rows of these blocks that point into block b absorb its lists; rows that have absorbed them before are left alone."""
    touched = [r for r in others if rel.summary[r].get(b) and rel.done.get(r, -1) < b]
    if touched and b in rel.parts:
        rows = rel.reps(rel.rows(touched), ("dst",), [b])
        rel.put(absorb(rows, rows.where(rel.at("dst") == b), rel.parts[b], rel.options), touched, event, b)


def column_block_closure_pruned(arcs: DataFrame, src: str = "src", dst: str = "dst", val: str | None = None, options: ClosureOptions | None = None) -> ClosureResult:
    """As the column-block method, but key-only predecessor lists name the rows to fetch; their upkeep is deferred."""
    options = options or ClosureOptions()
    if options.on_discard == "save":
        raise ValueError("partial updates of a shed block must be forgotten when predecessor lists are kept")
    full = options.reverse == "full"
    rel = _prepared(arcs, src, dst, val, options, contracts=not full)
    pred = _pred_parts(rel, rel.rows(rel.blocks).select("dst", "src"))

    def moved(b: int) -> None:
        """Block b was split: so are its predecessor lists, and later ones move on."""
        after = {k + (k > b): v for k, v in pred.items() if k != b}
        if b in pred:
            own = materialize(pred[b], "predecessors", own=rel.scope)
            after |= {k: own.where(rel.at("dst") == k) for k in (b, b + 1)}
        pred.clear()
        pred.update(after)

    b = 0
    while b < len(rel.blocks):
        if not rel.summary[b]:
            b += 1
            continue
        _closed_block(rel, b, lambda b: rel.rows([b]), "diagonal", moved)
        closed, own = rel.rows([b]), pred.get(b)
        b += 1
        if own is None:
            continue
        c = b - 1
        own = rel.reps(own, ("dst", "src"), range(b))
        if full:  # phases I and II keep the block's own lists current
            inner = closed.where(rel.at("dst") == c).select(F.col("src").alias("mid"), "dst")
            grown = own.unionByName(own.select(F.col("dst").alias("mid"), "src").join(inner, "mid").select("dst", "src")).distinct()
            own = pred[c] = materialize(grown, "predecessors", own=rel.scope)
        outside = own.where(rel.at("src") != c)
        named = sorted(r.b for r in outside.select(rel.at("src").alias("b")).distinct().collect() if r.b in rel.parts)  # at most one a block
        if named:
            rows, needed = rel.rows(named), outside.select("src").distinct()
            fetched = rel.reps(rows.join(needed, "src", "left_semi"), ("dst",), [c])
            changed = absorb(fetched, fetched.where(rel.at("dst") == c), closed, options)
            rel.put(changed.unionByName(rows.join(needed, "src", "left_anti")), named, "named rows", c)
        away = closed.where((rel.at("dst") != c) if full else (rel.at("dst") > c)).select(F.col("src").alias("mid"), "dst")
        fresh = away.join(own.select(F.col("dst").alias("mid"), "src"), "mid").select("dst", "src").distinct()
        for k, f in _pred_parts(rel, fresh).items():  # phase III in one step; lists without a deferred update are not read
            old = pred.get(k)
            pred[k] = f if old is None else materialize(old.unionByName(f).distinct(), "predecessors", own=rel.scope)
            superseded(old)
    reverse = reduce(DataFrame.unionByName, pred.values()).select(F.col("dst").alias("src"), F.col("src").alias("dst")) if full and pred else None
    return rel.result(len(rel.blocks), reverse)


def _pred_parts(rel: Relation, pairs: DataFrame) -> dict[int, DataFrame]:
    whole = materialize(pairs.withColumn("dst_block", rel.at("dst")), "predecessors", "dst_block", rel.scope)
    return {r.dst_block: whole.where(F.col("dst_block") == r.dst_block).drop("dst_block") for r in whole.select("dst_block").distinct().collect()}


def row_block_closure(arcs: DataFrame, src: str = "src", dst: str = "dst", val: str | None = None, options: ClosureOptions | None = None) -> ClosureResult:
    """Blocks of rows in two passes; a row block fetches outside lists only if one of its rows points at them.

    The first pass ends each row block at its diagonal. The second goes from the last row block to the first, so that the
    lists it fetches are final and one join completes a block: on any path, the first node behind the block stands in
    the row already, and its final list has the rest. A list is written once a pass.
    """
    options = options or ClosureOptions()
    rel = _prepared(arcs, src, dst, val, options)
    if options.bounds_pass2 is not None:
        return _second_pass_with(_first_pass(rel), options)
    if options.schedule == "right":
        return _row_block_right(rel)
    rel = _row_blocks(rel)
    return rel.result(2 * len(rel.blocks))


def _row_blocks(rel: Relation) -> Relation:
    _first_pass(rel)
    for b in reversed(rel.blocks):
        later = [c for c in rel.summary[b] if c > b and c in rel.parts]
        if later:
            rows = rel.reps(rel.parts[b], ("dst",), later)
            rel.put(absorb(rows, rows.where(rel.at("dst") > b), rel.rows(sorted(later)), rel.options), [b], "second pass", b)
    return rel


def _first_pass(rel: Relation) -> Relation:
    b = 0
    while b < len(rel.blocks):
        if rel.summary[b]:
            _closed_block(rel, b, lambda b: _gather(rel, b), "first pass")
        b += 1
    return rel


def _gather(rel: Relation, b: int) -> DataFrame:
    """The rows of block b with the lists of all earlier blocks absorbed; lists that no row points at stay unread.

    First the set of earlier nodes that each row needs grows by narrow joins, as often as a path can go up through the
    earlier blocks and not once a block; then one join fetches their lists. Values take the earlier blocks in order.
    """
    rows = rel.rows([b])
    earlier = [c for c in rel.blocks if c < b and c in rel.parts]
    if not any(rel.summary[b].get(c) for c in earlier) or rel.done.get(b, -1) >= b - 1:
        return rows
    if rel.options.algebra.valued:
        return _gather_in_order(rel, earlier, rows)
    before = F.col("dst") < rel.low(b)
    rows = rel.reps(rows, ("dst",), earlier)
    lists = rel.rows(earlier)
    needs = front = materialize(rows.where(before), "needs")
    while True:
        found = rel.reps(_product(front, lists.where(before), rel.options).distinct(), ("dst",), earlier)
        front = materialize(found.join(needs, ["src", "dst"], "left_anti"), "needs")
        if not front.limit(1).count():
            break
        needs = needs.unionByName(front)
    needs = materialize(needs, "needs")
    return absorb(rows.unionByName(needs), needs, lists.where(~before), rel.options)


def _gather_in_order(rel: Relation, earlier: list[int], rows: DataFrame) -> DataFrame:
    chained = 0
    for c in earlier:
        hits = rows.where(rel.at("dst") == c)
        rows = absorb(rows, hits, rel.parts[c], rel.options)
        chained += 1
        if chained % max(1, rel.options.chain // 3) == 0:
            rows = materialize(rows, "gathered")
    return rows


def _second_pass_with(rel: Relation, options: ClosureOptions) -> ClosureResult:
    """Second pass over other row blocks, from the last: each absorbs the final lists behind it and closes its diagonal."""
    again = Relation(rel.rows(rel.blocks), list(options.bounds_pass2), replace(options, partitioning="static"))
    for b in reversed(again.blocks):
        if b not in again.parts:
            continue
        rows, later = again.parts[b], [c for c in again.summary[b] if c > b and c in again.parts]
        with temporary(rel.spark):
            if later:
                rows = materialize(absorb(rows, rows.where(again.at("dst") > b), again.rows(sorted(later)), options), "gathered")
            again.put(_diagonal_rows(again, b, rows), [b], "second pass", b)
    for old in set(rel.versions.values()):
        old.discard()
    again.trace = rel.trace + again.trace
    return again.result(len(rel.blocks) + len(again.blocks))


def _row_block_right(rel: Relation) -> ClosureResult:
    """The same two passes, pushed: each finished block updates all row blocks below it, then, from the last, all above it."""
    b = 0
    while b < len(rel.blocks):
        if rel.summary[b]:
            _closed_block(rel, b, lambda b: rel.rows([b]), "first pass")
            _push(rel, b, [r for r in rel.blocks if r > b], "first pass")
        b += 1
    rel.done.clear()
    for c in reversed(rel.blocks):
        _push(rel, c, [r for r in rel.blocks if r < c], "second pass")
    return rel.result(2 * len(rel.blocks))


def elementwise_column_closure(arcs: DataFrame, src: str = "src", dst: str = "dst", val: str | None = None, options: ClosureOptions | None = None) -> ClosureResult:
    """Element by element in column order, in one task: for relations of at most ``max_kernel_nodes`` nodes."""
    options = options or ClosureOptions()
    own = normalise(arcs, src, dst, val, options.algebra, bool(options.witness))
    return ClosureResult(close_diagonal(own, options, _small(own, options), "columns"), 1)


def elementwise_row_closure(arcs: DataFrame, src: str = "src", dst: str = "dst", options: ClosureOptions | None = None) -> ClosureResult:
    """Element by element in row order and two passes, in one task."""
    options = options or ClosureOptions()
    own = normalise(arcs, src, dst, None, options.algebra)
    return ClosureResult(close_diagonal(own, options, _small(own, options), "rows"), 2)


def _small(arcs: DataFrame, options: ClosureOptions) -> int:
    nodes, most = arcs.select(F.col("src").alias("n")).union(arcs.select("dst")).distinct().count(), _kernel_nodes(options)
    if nodes > most:
        raise ValueError(f"{nodes} nodes: the element-wise methods run in one task of at most {most}")
    return nodes
