"""Trees of a relation, closed apart: their lists are ranges of places in one tour, so no list is written out to be known.

A weak component is a tree where no node has two arcs in (it branches along its arcs), or none has two arcs out (it branches
against them). The tour enters a node before those below it and leaves it after them; the relation of its steps is squared
until every step has found the end, which takes as many rounds as the number of nodes has binary digits, however deep the
tree. From then on what is below a node are the places from its own to its ``stop``, and what is above it are the ranges
that hold its place. Sums over all pairs follow from the places; ``pairs`` lists them, in parallel.

A relation of more than ``MOST_ARCS`` arcs is left to the blocks, as is a tree whose nodes have loops.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from closurelake.model import ClosureOptions
from closurelake.operators.contract import _MOD, MOST_ARCS, numbered
from closurelake.operators.kernel import weak_labels
from closurelake.runtime import materialize, ship_package, shuffle_width, superseded

#: places in a range of those that are listed together
RANGE = 1024
#: pairs that a task lists, when there are many
LISTED = 1 << 25


def rounds(nodes: int) -> int:
    """How often the steps of a tour are squared."""
    return (2 * nodes).bit_length()


def tour(above: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(place, stop) of every node in a tour of the trees; ``above``: the node above each, -1 for a root."""
    n = len(above)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    order = np.argsort(above, kind="stable")
    up = above[order]
    step = np.concatenate([np.arange(n, 2 * n), np.zeros(n, np.int64)])  # enter v: v, leave v: n + v
    first = np.flatnonzero(np.concatenate([[True], up[1:] != up[:-1]]) & (up >= 0))
    step[up[first]] = order[first]
    step[n + order] = np.where(up >= 0, n + up, n + order[np.searchsorted(up, 0) - 1])
    more = np.flatnonzero(up[1:] == up[:-1])
    step[n + order[more]] = order[more + 1]
    step = step.astype(np.int32 if n < 1 << 30 else np.int64)
    ahead = (np.arange(2 * n) < n).astype(step.dtype)  # nodes that are entered from here on
    for _ in range(rounds(n)):
        ahead += ahead[step]
        step = step[step]
    place = n - ahead[:n].astype(np.int64)
    return place, place + ahead[:n] - ahead[n:]


def above_sums(place: np.ndarray, stop: np.ndarray, own: np.ndarray) -> np.ndarray:
    """The sum of ``own`` over each node and all nodes above it."""
    by, ends = np.argsort(place), np.argsort(stop, kind="stable")
    entered = np.cumsum(own[by])
    left = np.concatenate([[0], np.cumsum(own[ends])])
    return entered[place] - left[np.searchsorted(stop[ends], place, "right")]


def tree_arcs(n: int, src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two masks of arcs: those of trees that branch along the arcs, and of those that only branch against them."""
    label = weak_labels(n, src, dst)
    tree = np.bincount(label[src], minlength=n) == np.bincount(label, minlength=n) - 1
    forks = [np.bincount(label[np.bincount(ends, minlength=n) > 1], minlength=n) > 0 for ends in (dst, src)]
    down, up = tree & ~forks[0], tree & forks[0] & ~forks[1]
    return down[label[src]], up[label[src]]


def trees_apart(arcs: DataFrame, options: ClosureOptions) -> tuple[DataFrame | None, DataFrame]:
    """(node, place, stop, depth, up[, far]) of the nodes of trees, and the arcs of all other components.

    ``up``: the tree branches against its arcs, so that lists go from a node to those above it. ``far``: the sum of the
    values between the root and the node, where values are integers that add up.
    """
    a, valued = options.algebra, options.algebra.valued
    if valued and (a.join != "+" or options.witness or not isinstance(arcs.schema["val"].dataType, T.IntegralType)):
        return None, arcs
    if arcs.count() > MOST_ARCS:
        return None, arcs
    ship_package(arcs.sparkSession)
    names = ["node", "place", "stop", "depth", "up"] + ["far"] * valued
    kinds = [arcs.schema["src"].dataType, T.LongType(), T.LongType(), T.LongType(), T.BooleanType()] + [T.LongType()] * valued

    def find(table: pa.Table) -> pa.Table:
        keys, i, j = numbered(table)
        n = len(keys)
        down, up = tree_arcs(n, i, j)
        own = np.zeros(n, np.int64)
        if valued:
            v = table.column("val").to_numpy().astype(np.int64)
            if max(abs(int(v.min())), abs(int(v.max()))) * n >= 1 << 62:
                down, up = down & False, up & False
            own[j[down]], own[i[up]] = v[down], v[up]
        above, taken = np.full(n, -1), np.zeros(n, np.bool_)
        above[j[down]], above[i[up]] = i[down], j[up]
        against = np.zeros(n, np.bool_)
        against[i[up]] = against[j[up]] = True
        taken[i[down]] = taken[j[down]] = True
        nodes = np.flatnonzero(taken | against)
        at = np.zeros(n, np.int64)
        at[nodes] = np.arange(len(nodes))
        top = above[nodes]
        place, stop = tour(np.where(top >= 0, at[top], -1))
        found = [keys.take(pa.array(nodes)), place, stop, above_sums(place, stop, np.ones(len(nodes), np.int64)) - 1, against[nodes]]
        return pa.table(dict(zip(names, found + [above_sums(place, stop, own[nodes])] * valued, strict=True)))

    schema = T.StructType([T.StructField(k, t) for k, t in zip(names, kinds, strict=True)])
    found = materialize(arcs.withColumn("all", F.lit(0)).groupBy("all").applyInArrow(find, schema), "trees")
    if not found.limit(1).count():
        superseded(found)
        return None, arcs
    rest = materialize(arcs.join(found.select(F.col("node").alias("src")), "src", "left_anti").select(*arcs.columns), "arcs")
    superseded(arcs)
    return found, rest


def pairs(trees: DataFrame, schema: T.StructType) -> DataFrame:
    """All pairs: a range of places a group, with the part of every list that is in it."""
    ship_package(trees.sparkSession)
    valued = "far" in trees.columns
    rows = trees if valued else trees.withColumn("far", F.lit(0).cast("bigint"))
    block = lambda c: F.floor(c / RANGE).cast("bigint")
    nodes = rows.select(block(F.col("place")).alias("block"), F.lit(0).alias("kind"), "node", "place", "stop", "far", "up")
    lists = rows.where("stop - place > 1").select(F.explode(F.sequence(block(F.col("place") + 1), block(F.col("stop") - 1))).alias("block"), F.lit(1).alias("kind"), "node", "place", "stop", "far", "up")
    out = T.StructType([T.StructField(k, schema[k].dataType) for k in ("src", "dst", *["val"] * valued)])

    def run(batches):
        block, held = None, None
        for batch in batches:
            t = pa.Table.from_batches([batch])
            labels, kinds = t.column("block").to_numpy(), t.column("kind").to_numpy()
            cuts = np.flatnonzero(np.concatenate([[True], (labels[1:] != labels[:-1]) | (kinds[1:] != kinds[:-1])])).tolist() + [len(labels)]
            for first, stop in zip(cuts[:-1], cuts[1:], strict=True):
                part = t.slice(first, stop - first)
                if kinds[first] == 0:  # the nodes of a range come before the lists that reach into it
                    held = pa.concat_tables([held, part]) if block == labels[first] else part
                    block = labels[first]
                    continue
                own, far, low = held.column("node").combine_chunks(), held.column("far").to_numpy(), block * RANGE
                node, start, end, base, up = (part.column(c).combine_chunks() for c in ("node", "place", "stop", "far", "up"))
                start, end = np.maximum(start.to_numpy() + 1, low) - low, np.minimum(end.to_numpy(), low + RANGE) - low
                base, up = base.to_numpy(), up.to_numpy(zero_copy_only=False)
                size = np.cumsum(end - start)
                k = 0
                while k < len(size):  # some 100 000 pairs at once
                    m = max(k + 1, int(np.searchsorted(size, (size[k - 1] if k else 0) + 100_000)))
                    for way in (False, True):
                        which = k + np.flatnonzero(up[k:m] == way)
                        n = end[which] - start[which]
                        if not n.sum():
                            continue
                        a = np.repeat(which, n)
                        d = np.repeat(start[which] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
                        ends = [node.take(pa.array(a)), own.take(pa.array(d))]
                        got = dict(zip(("src", "dst"), ends[::-1] if way else ends, strict=True))
                        if valued:
                            got["val"] = pa.array(far[d] - base[a])
                        yield from pa.table(got).cast(pa.schema([(f, arrow[f]) for f in got])).to_batches()
                    k = m

    from pyspark.sql.pandas.types import to_arrow_type

    arrow = {f.name: to_arrow_type(f.dataType) for f in out}
    width = max(shuffle_width(trees.sparkSession), 2 * trees.sparkSession.sparkContext.defaultParallelism)
    return nodes.unionByName(lists).repartition(width, "block").sortWithinPartitions("block", "kind", "place").mapInArrow(run, out)


def lists(trees: DataFrame, chunk: int | None) -> DataFrame:
    """(node, chunk, list) of the nodes of trees: each list is made where it goes out, so no pair is shuffled or written.

    What is below a node is a slice of the tour; what is above it stands on the stack of a walk along the places. Tasks take
    ranges of places with about the same number of pairs. The tour, of up to ``MOST_ARCS`` arcs, goes to every worker.
    """
    spark = trees.sparkSession
    ship_package(spark)
    table = trees.select("node", "place", "stop", "depth", "up").toArrow()
    order = np.argsort(table.column("place").to_numpy())
    node = table.column("node").combine_chunks().take(pa.array(order))
    stop, depth, up = (table.column(c).to_numpy()[order] for c in ("stop", "depth", "up"))
    by_key = pc.sort_indices(node).to_numpy()
    rank = np.empty(len(order), np.int32)
    rank[by_key] = np.arange(len(order), dtype=np.int32)
    size = np.where(up, depth, stop - np.arange(len(order)) - 1)
    before = np.cumsum(size) - size
    tasks = int(max(shuffle_width(spark), 2 * spark.sparkContext.defaultParallelism, size.sum() // LISTED))
    cuts = np.unique(np.searchsorted(before, np.arange(tasks) * (size.sum() / tasks), "left").clip(0, len(order)))
    cuts = np.unique(np.concatenate([[0], cuts, [len(order)]])).tolist()
    known = spark.sparkContext.broadcast((node.take(pa.array(by_key)), rank, stop, up, size))
    kind, batch = trees.schema["node"].dataType, LISTED // 32
    out = T.StructType([T.StructField("node", kind), T.StructField("chunk", T.IntegerType()), T.StructField("list", T.ArrayType(kind))])

    def whole(first: int, last: int):
        """(place, sorted ranks of its list) of the nodes in a range of places."""
        keys, rank, stop, up, size = known.value
        above, n = np.flatnonzero(stop[:first] > first), 0
        stack = np.empty(max(1, len(above) + last - first), np.int64)
        stack[: len(above)], n = above, len(above)
        for p in range(first, last):
            while n and stop[stack[n - 1]] <= p:
                n -= 1
            if size[p]:
                yield p, np.sort(rank[stack[:n]] if up[p] else rank[p + 1 : stop[p]])
            stack[n] = p
            n += 1

    def run(batches):
        for part in batches:
            for first, last in zip(*(c.to_pylist() for c in part.columns), strict=True):
                held, n = [], 0
                for p, ranks in whole(first, last):
                    for k in range(0, len(ranks), chunk or len(ranks)):
                        held.append((p, k // (chunk or len(ranks)), ranks[k : k + (chunk or len(ranks))]))
                        n += len(held[-1][2])
                        if n >= batch or len(held) >= 10_000:
                            yield packed(held)
                            held, n = [], 0
                if held:
                    yield packed(held)

    def packed(held: list) -> pa.RecordBatch:
        keys, rank = known.value[:2]
        ends = np.cumsum([0] + [len(r) for _, _, r in held])
        listed = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), keys.take(pa.array(np.concatenate([r for _, _, r in held]))))
        places = np.array([p for p, _, _ in held])
        return pa.RecordBatch.from_arrays([keys.take(pa.array(rank[places])), pa.array([k for _, k, _ in held], pa.int32()), listed], names=["node", "chunk", "list"])

    ranges = spark.createDataFrame(list(zip(range(len(cuts) - 1), cuts[:-1], cuts[1:], strict=True)), "range int, first long, last long")
    return ranges.repartitionById(max(1, len(cuts) - 1), F.col("range")).select("first", "last").mapInArrow(run, out)


def at_least(values: np.ndarray, k: np.ndarray, t: np.ndarray, bits: int) -> np.ndarray:
    """How many of the first ``k`` values are ``t`` or more, for every k and t; values and t have at most ``bits`` bits."""
    low, high, n = np.zeros_like(k), k.copy(), np.zeros(len(k), np.int64)
    for bit in reversed(range(bits)):
        one = (values >> bit) & 1 == 1
        zeros = np.concatenate([[0], np.cumsum(~one)])
        low0, high0, asked = zeros[low], zeros[high], (t >> bit) & 1 == 1
        n += np.where(asked, 0, (high - low) - (high0 - low0))
        low, high = np.where(asked, zeros[-1] + low - low0, low0), np.where(asked, zeros[-1] + high - high0, high0)
        values = np.concatenate([values[~one], values[one]])
    return n + high - low


def sums(trees: DataFrame, src: int = 31, dst: int = 1) -> DataFrame:
    """(pairs, sum_src, sum_dst, mix, total, most) over all pairs of trees with nodes and values of at least 0.

    mix adds (src * ``src`` + dst * ``dst`` + val) mod 1 000 003, total and most are of the values. The residue of a pair is the sum
    of one for each end, less the modulus where they reach it; how often they do is counted among the nodes above each node,
    which are those entered before it and not yet left.
    """
    ship_package(trees.sparkSession)
    valued = "far" in trees.columns
    names = ("pairs", "sum_src", "sum_dst", "mix", "total", "most")

    def count(table: pa.Table) -> pa.Table:
        node, place, stop, depth = (table.column(c).to_numpy().astype(np.int64) for c in ("node", "place", "stop", "depth"))
        up = table.column("up").to_numpy()
        far = table.column("far").to_numpy() if valued else np.zeros(len(node), np.int64)
        below = stop - place - 1
        as_src, as_dst = np.where(up, depth, below), np.where(up, below, depth)
        sign = np.where(up, -1, 1)
        x, y = ((node % _MOD * f + s * (far % _MOD)) % _MOD for f, s in ((src, -sign), (dst, sign)))
        over_, under = np.where(up, y, x), np.where(up, x, y)
        limit, bits = _MOD - under, _MOD.bit_length()
        by, ends = np.argsort(place), np.argsort(stop, kind="stable")
        over = at_least(over_[by], place, limit, bits).sum() - at_least(over_[ends], np.searchsorted(stop[ends], place, "right"), limit, bits).sum()
        dot = lambda a, b: int(np.dot(a.astype(object), b.astype(object)))
        total = dot(far * sign, as_dst) - dot(far * sign, as_src)
        got = (int(below.sum()), dot(node, as_src), dot(node, as_dst), dot(x, as_src) + dot(y, as_dst) - _MOD * int(over), total, int(far.max()))
        return pa.table({k: pa.array([v], pa.int64()) for k, v in zip(names, got, strict=True)})

    return trees.withColumn("all", F.lit(0)).groupBy("all").applyInArrow(count, ", ".join(f"{k} long" for k in names))
