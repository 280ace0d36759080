"""Numbering, blocks and lists of an arc relation."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from closurelake.algebra import Algebra
from closurelake.runtime import materialize, shuffle_width


def null_rows(src: str, dst: str, val: str | None) -> Column:
    """Whether a row is no arc: an end is null, or the value where values count."""
    return reduce(lambda a, b: a | b, (F.col(c).isNull() for c in (src, dst, val) if c))


def normalise(arcs: DataFrame, src: str, dst: str, val: str | None, algebra: Algebra, witness: bool = False) -> DataFrame:
    """The arcs as a set of (src, dst[, val[, via]]): rows with a null end or value go, parallel arcs are reduced to the best."""
    value = val if algebra.valued else None
    kept = arcs.where(~null_rows(src, dst, value)).select(F.col(src).alias("src"), F.col(dst).alias("dst"), *([F.col(val).alias("val")] if value else []))
    if not algebra.valued:
        return kept.distinct()
    reduced = kept.groupBy("src", "dst").agg(algebra.best("val").alias("val"))
    return reduced.withColumn("via", F.lit(None).cast(kept.schema["src"].dataType)) if witness else reduced


def block_of(node: Column, bounds: list) -> Column:
    """The number of the block that holds ``node``; bounds are the first nodes of blocks 1, 2, ..."""
    if not bounds:
        return F.lit(0)
    if len(bounds) <= 16:
        return sum(((node >= F.lit(b)).cast("int") for b in bounds[1:]), (node >= F.lit(bounds[0])).cast("int"))
    return F.aggregate(F.array(*map(F.lit, bounds)), F.lit(0), lambda n, b: n + (node >= b).cast("int"))


def even_bounds(arcs: DataFrame, blocks: int, columns: tuple[str, ...] = ("src", "dst")) -> list:
    """First nodes of blocks that hold about the same number of arcs, of sources and targets alike or of one of them."""
    if blocks < 2:
        return []
    ends = reduce(DataFrame.unionByName, (arcs.select(F.col(c).alias("n")) for c in columns))
    if isinstance(arcs.schema["src"].dataType, T.NumericType):
        cuts, low = ends.agg(F.percentile_approx("n", F.array(*(F.lit(i / blocks) for i in range(1, blocks))), 100 * blocks), F.min("n")).first()
        return sorted({c for c in cuts or [] if c > low})
    # keys without percentiles: the ends of ranges made by Spark's own sampling
    ranged = ends.repartitionByRange(blocks, "n").groupBy(F.spark_partition_id().alias("p")).agg(F.min("n").alias("first")).orderBy("first").collect()
    return [r["first"] for r in ranged[1:]]


def spread_bounds(arcs: DataFrame, blocks: int) -> list:
    """``even_bounds``, or where a few nodes have so many arcs that bounds coincide, of blocks with about the same number of nodes."""
    bounds = even_bounds(arcs, blocks)
    if len(bounds) >= blocks - 1:
        return bounds
    nodes = arcs.select("src").unionByName(arcs.select(F.col("dst").alias("src"))).distinct()
    return even_bounds(nodes, blocks, ("src",))


def counted_bounds(rows: DataFrame, column: str, size: int, most: int) -> list[int]:
    """First values of ranges that hold about ``size`` rows each, of an integer column that has no nulls; at most ``most`` ranges.

    Rows are counted in equal steps of the values, 64 a range, which is cheaper than percentiles and evens out less.
    """
    n, low, high = rows.agg(F.count(F.lit(1)), F.min(column), F.max(column)).first()
    ranges = min(most, -(-n // size))
    if ranges < 2 or low == high:
        return []
    step = max(1, (high - low) // (64 * ranges))
    down = F.expr(f"CASE WHEN `{column}` >= 0 THEN `{column}` div {step}L ELSE -1L - (-1L - `{column}`) div {step}L END")
    counts = sorted(rows.groupBy(down.alias("at")).count().collect())  # at most 64 rows a range and a few
    bounds, before = [], 0
    for at, here in counts:
        if before * ranges >= n * (len(bounds) + 1):
            bounds.append(at * step)
        before += here
    return bounds


def plan_blocks(sizes: DataFrame, memory: int, fill: float = 0.5, node: str = "node", size: str = "size") -> DataFrame:
    """(first node, nodes, size) of each block when consecutive lists are packed until ``fill * memory`` is reached.

    Greedy packing needs the lists in order, so running sums are made by ranges first; inside the result a block is
    the set of nodes whose running sum falls into the same multiple of the limit, which differs from one-by-one greedy
    packing by at most one list a block.
    """
    limit = max(1, int(memory * fill))
    ranged = materialize(sizes.select(F.col(node).alias("node"), F.col(size).cast("long").alias("size")).repartitionByRange(shuffle_width(sizes.sparkSession), "node").withColumn("part", F.spark_partition_id()), "list-sizes")
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = ranged.groupBy("part").agg(F.sum("size").alias("s")).select("part", F.coalesce(F.sum("s").over(before), F.lit(0)).alias("before"))  # a row a partition
    running = F.sum("size").over(Window.partitionBy("part").orderBy("node")) + F.col("before") - F.col("size")
    placed = ranged.join(F.broadcast(offsets), "part").withColumn("block", F.floor(running / limit))
    return placed.groupBy("block").agg(F.min("node").alias("first_node"), F.count(F.lit(1)).alias("nodes"), F.sum("size").alias("size"))


def densify(arcs: DataFrame, src: str = "src", dst: str = "dst", order: str = "natural", given: DataFrame | None = None) -> DataFrame:
    """(key, node): keys of any orderable type numbered 0, 1, ..., without a global window.

    ``order``: "natural", the keys' own; "hash", none; "bfs", by the fewest arcs from a node without arcs into it (nodes on
    cycles that none reaches come last), which keeps arcs short; "topological", by the most arcs, for acyclic relations;
    "given", by column ``place`` of ``given`` (key, place).
    """
    keys = arcs.select(F.col(src).alias("key")).unionByName(arcs.select(F.col(dst).alias("key"))).where("key is not null").distinct()
    if order == "natural":
        placed = keys.withColumn("place", F.lit(0))
    elif order == "hash":
        placed = keys.withColumn("place", F.xxhash64("key"))
    elif order == "given":
        placed = keys.join(given.select("key", "place"), "key", "left")
    else:
        placed = keys.join(_levels(arcs.select(F.col(src).alias("src"), F.col(dst).alias("dst")).dropna().distinct(), order), "key", "left").withColumn("place", F.coalesce("place", F.lit(1 << 62)))
    ranged = materialize(placed.repartitionByRange(shuffle_width(arcs.sparkSession), "place", "key").withColumn("part", F.spark_partition_id()), "keys")
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = ranged.groupBy("part").agg(F.count(F.lit(1)).alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))  # a row a partition
    return ranged.join(F.broadcast(offsets), "part").select("key", (F.row_number().over(Window.partitionBy("part").orderBy("place", "key")) - 1 + F.col("before")).cast("long").alias("node"))


def _levels(arcs: DataFrame, order: str) -> DataFrame:
    """(key, place): the level of each node, a round a level. "topological": a node leaves when no arc into it is left."""
    if order not in ("bfs", "topological"):
        raise ValueError(f"unknown order {order}")
    left = materialize(arcs.where("src <> dst") if order == "bfs" else arcs, "level-arcs")
    heads = left.select(F.col("dst").alias("key")).distinct()
    front = materialize(left.select(F.col("src").alias("key")).distinct().join(heads, "key", "left_anti"), "level")
    done, level = front.withColumn("place", F.lit(0).cast("long")), 0
    while front.limit(1).count():
        level += 1
        if order == "bfs":
            front = left.join(front.withColumnRenamed("key", "src"), "src", "left_semi").select(F.col("dst").alias("key")).distinct().join(done, "key", "left_anti")
        else:
            rest = materialize(left.join(front.withColumnRenamed("key", "src"), "src", "left_anti"), "level-arcs")
            front = left.select(F.col("dst").alias("key")).distinct().join(rest.select(F.col("dst").alias("key")), "key", "left_anti")
            left = rest
        front = materialize(front, "level")
        done = done.unionByName(front.withColumn("place", F.lit(level).cast("long")))
    if order == "topological" and left.limit(1).count():
        raise ValueError("a topological order needs an acyclic relation")
    return done


def chunked_lists(pairs: DataFrame, node: str = "src", other: str = "dst", chunk: int | None = 100_000) -> DataFrame:
    """(src, chunk, list): the sorted list of every node, cut at ``chunk`` entries; None leaves lists whole, which then have to fit into a row."""
    if chunk is None:
        return pairs.groupBy(F.col(node).alias("node")).agg(F.array_sort(F.collect_list(other)).alias("list")).select("node", F.lit(0).alias("chunk"), "list")
    rank = F.row_number().over(Window.partitionBy(node).orderBy(other)) - 1
    cut = pairs.select(node, other, F.floor(rank / chunk).cast("int").alias("chunk"))
    return cut.groupBy(F.col(node).alias("node"), "chunk").agg(F.array_sort(F.collect_list(other)).alias("list"))


def block_summary(pairs: DataFrame, bounds: list) -> DataFrame:
    """Arcs for each pair of blocks."""
    return pairs.groupBy(block_of(F.col("src"), bounds).alias("src_block"), block_of(F.col("dst"), bounds).alias("dst_block")).agg(F.count(F.lit(1)).alias("n_arcs"), F.min("dst").alias("min_dst"), F.max("dst").alias("max_dst"))


def degree_profile(arcs: DataFrame) -> DataFrame:
    """Nodes, arcs, mean degree, and the largest out- and in-degree."""
    none = F.lit(0).cast("bigint")
    ends = arcs.select(F.col("src").alias("n"), F.lit(1).cast("bigint").alias("o"), none.alias("i")).unionByName(arcs.select(F.col("dst").alias("n"), none.alias("o"), F.lit(1).cast("bigint").alias("i")))
    each = ends.groupBy("n").agg(F.sum("o").alias("o"), F.sum("i").alias("i"))
    count = F.count(F.lit(1))
    return each.agg(count.alias("nodes"), F.sum("o").alias("arcs"), F.sum((F.col("o") > 0).cast("bigint")).alias("sources"), F.max("o").alias("max_out"), F.max("i").alias("max_in"), F.round(F.sum("o") / count, 6).alias("mean_degree"))


def arc_length_profile(arcs: DataFrame, v: int | Column) -> DataFrame:
    """Mean and largest arc length when nodes are numbered on a circle of v."""
    d = F.abs(F.col("src") - F.col("dst"))
    v = F.lit(v) if isinstance(v, int) else v
    length = F.least(d, v - d)
    return arcs.agg(F.count(F.lit(1)).alias("arcs"), F.sum(length).alias("total_length"), F.round(F.avg(length), 6).alias("mean_length"), F.max(length).alias("max_length"))


def branching_profile(arcs: DataFrame) -> DataFrame:
    """Nodes that branch, and their mean branching factor."""
    return arcs.groupBy("src").count().agg(F.count(F.lit(1)).alias("non_leaf"), F.sum("count").alias("arcs"), F.round(F.avg("count"), 6).alias("branching"), F.max("count").alias("max_branching"))


def list_stats(pairs: DataFrame, hub: int = 1_000_000) -> DataFrame:
    """Number, mean and largest length of the successor lists, about their median and 99th percentile, and how many are hubs."""
    each = pairs.groupBy("src").agg(F.count(F.lit(1)).alias("n"))
    return each.agg(F.count(F.lit(1)).alias("lists"), F.sum("n").alias("pairs"), F.round(F.avg("n"), 6).alias("mean_length"), F.percentile_approx("n", 0.5).alias("median_length"), F.percentile_approx("n", 0.99).alias("p99_length"), F.max("n").alias("longest"), F.count_if(F.col("n") >= hub).alias("hubs"))
