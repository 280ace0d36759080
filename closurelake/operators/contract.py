"""What can be done to a large relation before its blocks: strong components contract in parallel, small weak components close apart.

Strong components. Arcs inside ranges of nodes are searched for cycles, a range a task; one node stands for those of a cycle
from then on. Ranges hold more nodes each time, as there are fewer left; where a round finds nothing, they hold more arcs,
up to ``MOST_ARCS``. What is not found here is left to the blocks, so nothing is lost by the bounds. The first round takes
all arcs as they are; before later ones of several tasks, what has no arc in or no arc out goes.

Sources. What no arc leads to, as most of the nodes before a large component, takes the final lists of the others in one join.

Sums over pairs need no pair of merged nodes: they follow from the rows between the nodes that stand for others.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from closurelake.operators.components import component_labels
from closurelake.operators.kernel import distinct, fewer_arcs, strong_nodes, weak_labels
from closurelake.operators.layout import block_of, counted_bounds, even_bounds
from closurelake.runtime import materialize, ship_package, superseded

#: arcs that a task searches at first, and at most
SOME_ARCS, MOST_ARCS = 400_000, 8_000_000
MOST_RANGES = 256
#: arcs that a task gathers before it drops repeated ones
COMBINED_ARCS = 2_000_000


def numbered(table: pa.Table) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """The nodes in key order, and both ends of all rows as places in it."""
    src, dst = (table.column(c).combine_chunks() for c in ("src", "dst"))
    if pa.types.is_signed_integer(src.type) and src.type == dst.type and len(src):
        i, j = (c.to_numpy(zero_copy_only=False).astype(np.int64) for c in (src, dst))
        low, high = min(int(i.min()), int(j.min())), max(int(i.max()), int(j.max()))
        if high - low <= 8 * len(i) + 1024:  # close together: a mark for each key there might be
            i, j = i - low, j - low
            there = np.zeros(high - low + 1, np.bool_)
            there[i] = there[j] = True
            place = np.cumsum(there) - 1
            return pa.array(np.flatnonzero(there) + low).cast(src.type), place[i], place[j]
    keys = pa.chunked_array([src, dst]).unique().sort()
    return keys, *(pc.index_in(c, value_set=keys).to_numpy(zero_copy_only=False).astype(np.int64) for c in (src, dst))


def combined(arcs: DataFrame, least: int) -> DataFrame:
    """Arcs (src, dst) of integers with the same closure: once each, and what they connect both ways in a range of nodes is a chain both ways.

    Tasks send the arcs as arrays to the ranges of their sources, so no row is shuffled by itself. A single range of up to
    ``least`` sources is left to the blocks; what arcs of several ranges connect is left to the search for cycles.
    """
    spark = arcs.sparkSession
    ship_package(spark)
    bounds = counted_bounds(arcs, "src", SOME_ARCS, MOST_RANGES)
    firsts, limit, schema = np.array(bounds, np.int64), COMBINED_ARCS, T.StructType([T.StructField(c, arcs.schema[c].dataType) for c in ("src", "dst")])
    kinds = [to_arrow_type(f.dataType) for f in schema]

    def once(held: list, fewer: bool) -> tuple[np.ndarray, np.ndarray]:
        """The arcs in order."""
        keys, i, j = numbered(pa.table({"src": np.concatenate([a for a, _ in held]), "dst": np.concatenate([b for _, b in held])}))
        n = len(keys)
        if fewer and np.count_nonzero(np.bincount(i, minlength=n)) > (0 if bounds else least):
            i, j = fewer_arcs(n, i, j)
        else:
            pairs = distinct(i * n + j)
            i, j = pairs // n, pairs % n
        keys = keys.to_numpy(zero_copy_only=False)
        return keys[i], keys[j]

    def full(parts, fewer: bool):
        """The arcs of all parts, as many at a time as a task holds."""
        held, n = [], 0
        for part in parts:
            held.append(part)
            n += len(part[0])
            if n >= limit:
                held = [once(held, fewer)]
                n = len(held[0][0])
                if 2 * n > limit:  # no room for as many again
                    yield held[0]
                    held, n = [], 0
        if n:
            yield once(held, fewer)

    def deal(batches):
        for src, dst in full((tuple(c.to_numpy(zero_copy_only=False).astype(np.int64) for c in b.columns) for b in batches), False):
            cut = [0, *np.searchsorted(src, firsts).tolist(), len(src)]
            for r in range(len(cut) - 1):
                if cut[r + 1] > cut[r]:
                    yield pa.RecordBatch.from_pydict({"range": pa.array([r], pa.int32()), "src": [src[cut[r] : cut[r + 1]].tobytes()], "dst": [dst[cut[r] : cut[r + 1]].tobytes()]})

    def fewer(batches):
        parts = (tuple(np.frombuffer(c[k].as_buffer(), np.int64) for c in b.columns) for b in batches for k in range(len(b)))
        for ends in full(parts, True):
            yield from pa.table([pa.array(x).cast(k) for x, k in zip(ends, kinds, strict=True)], names=["src", "dst"]).to_batches(max_chunksize=100_000)

    dealt = arcs.select("src", "dst").mapInArrow(deal, "range int, src binary, dst binary").repartitionById(len(bounds) + 1, F.col("range"))
    rows = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "200000")  # rows of two numbers; bytes have a bound of their own
    try:
        return materialize(dealt.select("src", "dst").mapInArrow(fewer, schema).distinct(), "arcs")
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", rows)


def _replaced(rows: DataFrame, known: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    """Rows with ``known`` nodes (node, rep) replaced."""
    names = rows.columns
    for c in columns:
        rows = rows.join(known.withColumnRenamed("node", c), c, "left").withColumn(c, F.coalesce("rep", c)).drop("rep")
    return rows.select(*names)


def expanded(rows: DataFrame, members: DataFrame | None) -> DataFrame:
    """Rows with every end that stands for others replaced by all of its nodes."""
    if members is None:
        return rows
    names = rows.columns
    for c in ("src", "dst"):
        rows = rows.join(members.withColumnRenamed("rep", c), c, "left").withColumn(c, F.coalesce("node", c)).drop("node")
    return rows.select(*names)


def contracted(arcs: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """The arcs between the nodes that stand for others, and (node, rep) of all nodes of contracted components, or None.

    A component that contracts keeps a loop, as its node reaches itself.
    """
    up, down, n = arcs.agg(F.max((F.col("src") < F.col("dst")).cast("int")), F.max((F.col("src") > F.col("dst")).cast("int")), F.count_if(F.col("src") != F.col("dst"))).first()
    if not (up and down):  # all arcs go one way: no cycle but loops
        return arcs, None
    ship_package(arcs.sparkSession)
    members, size, cyclic = None, SOME_ARCS, arcs.where("src <> dst")
    while n:
        ranges = min(MOST_RANGES, -(-n // size))
        bounds = even_bounds(cyclic, ranges, ("src",))
        found = materialize(_cycles(cyclic, bounds), "merged")
        some = found.count()
        if some:
            before, old = arcs, members
            arcs = materialize(_replaced(arcs, found, ("src", "dst")).distinct(), "arcs")
            if members is None:
                members = found
            else:
                moved = members.join(found.select(F.col("node").alias("rep"), F.col("rep").alias("to")), "rep", "left").select("node", F.coalesce("to", "rep").alias("rep"))
                members = materialize(moved.unionByName(found.join(members.select("node"), "node", "left_anti")), "members")
                superseded(old, found)
            superseded(before)
        superseded(cyclic)
        if not bounds or (not some and size >= MOST_ARCS):
            break
        if some * 10 < n:  # little found: wider ranges
            size = min(MOST_ARCS, size * 5)
        cyclic = arcs.where("src <> dst")
        n = cyclic.count()
        if n > SOME_ARCS:  # more than one task searches
            for _ in range(2):  # what has no arc in or no arc out is in no cycle
                for a, b in (("src", "dst"), ("dst", "src")):
                    cyclic = cyclic.join(cyclic.select(F.col(a).alias(b)).distinct(), b, "left_semi").select("src", "dst")
                cyclic = materialize(cyclic, "cyclic")
            n = cyclic.count()
    return arcs, members


def _cycles(arcs: DataFrame, bounds: list) -> DataFrame:
    """(node, rep) of the nodes of cycles that lie inside one range of nodes; each range is searched in one task."""
    kind = arcs.schema["src"].dataType
    out = T.StructType([T.StructField("node", kind), T.StructField("rep", kind)])
    dealt = T.StructType([T.StructField("range", T.IntegerType()), T.StructField("src", kind), T.StructField("dst", kind)])
    if isinstance(kind, T.IntegralType):  # Spark would compare each node with each bound
        firsts = np.array(bounds, np.int64)

        def deal(batches):
            for batch in batches:
                src, dst = (np.searchsorted(firsts, c.to_numpy(zero_copy_only=False), "right") for c in batch.columns)
                rows = pa.RecordBatch.from_arrays([pa.array(src.astype(np.int32)), *batch.columns], names=["range", "src", "dst"])
                yield rows.filter(pa.array(src == dst))

        inside = arcs.select("src", "dst").mapInArrow(deal, dealt)
    else:
        inside = arcs.select(block_of(F.col("src"), bounds).alias("range"), "src", "dst").where(F.col("range") == block_of(F.col("dst"), bounds))

    def find(batches):
        held = list(batches)
        if held:
            keys, i, j = numbered(pa.Table.from_batches(held))
            a, b = strong_nodes(len(keys), i, j)
            yield from pa.table({"node": keys.take(pa.array(a)), "rep": keys.take(pa.array(b))}).to_batches(max_chunksize=100_000)

    return inside.repartitionById(len(bounds) + 1, F.col("range")).select("src", "dst").mapInArrow(find, out)


def sources_apart(arcs: DataFrame) -> tuple[DataFrame | None, DataFrame]:
    """The arcs of nodes that no arc leads to, which are between the ends of no path, or None; and all other arcs."""
    heads = materialize(arcs.select(F.col("dst").alias("src")).distinct(), "heads")
    own = materialize(arcs.join(heads, "src", "left_anti").select("src", "dst"), "sources")
    if not own.limit(1).count():
        superseded(heads, own)
        return None, arcs
    rest = materialize(arcs.join(heads, "src", "left_semi").select("src", "dst"), "arcs")
    superseded(heads, arcs)
    return own, rest


def small_components(arcs: DataFrame, most: int) -> tuple[DataFrame, DataFrame, DataFrame] | None:
    """The arcs of weak components of at most ``most`` nodes, with ``label`` and ``nodes`` of the component, all other arcs, and the table behind both.

    None if there are no such components. Labels are made in one task for up to ``MOST_ARCS`` arcs, by joins beyond.
    """
    ship_package(arcs.sparkSession)
    kind = arcs.schema["src"].dataType
    if arcs.count() <= MOST_ARCS:

        def label(table: pa.Table) -> pa.Table:
            keys, i, j = numbered(table)
            return pa.table({"node": keys, "label": keys.take(pa.array(weak_labels(len(keys), i, j)))})

        ends = arcs.select("src", "dst").withColumn("all", F.lit(0))
        labels = ends.groupBy("all").applyInArrow(label, T.StructType([T.StructField("node", kind), T.StructField("label", kind)]))
    else:
        loops = arcs.where("src = dst").select(F.col("src").alias("node"), F.col("src").alias("label"))
        joined = component_labels(arcs, "src", "dst")
        labels = joined.unionByName(loops.join(joined, "node", "left_anti").distinct())
    labels = materialize(labels, "labels")
    small = materialize(labels.groupBy("label").agg(F.count(F.lit(1)).alias("nodes")).where(F.col("nodes") <= most), "small")
    if not small.limit(1).count():
        superseded(labels, small)
        return None
    named = arcs.join(labels.select(F.col("node").alias("src"), "label"), "src").join(small, "label", "left")
    named = materialize(named.select(*arcs.columns, "label", "nodes"), "labelled")
    superseded(labels, small)
    return named.where("nodes is not null"), named.where("nodes is null").select(*arcs.columns), named


_MOD = 1_000_003


def sums(rows: DataFrame, members: DataFrame) -> DataFrame:
    """(pairs, sum_src, sum_dst, mix) over all pairs of the nodes (node >= 0) that ``rows`` stand for.

    mix adds (31 src + dst) mod 1 000 003. With both residues known, that is their sum less the modulus where they reach it,
    and how often they do follows from ranks: for the nodes of the smaller side, how many residues of the larger side, of
    which there are at most as many as the modulus, are large enough. Both residues follow from the node's own, so one
    table of how often a component has each is all that is read of the members; a component with itself needs no more.
    """
    ship_package(rows.sparkSession)
    x = F.pmod(F.col("y") * 31, F.lit(_MOD))
    m = members.select("node", "rep", F.pmod("node", F.lit(_MOD)).cast("bigint").alias("y")).groupBy("rep", "y").agg(F.count(F.lit(1)).alias("times"), F.sum("node").alias("s"))
    m = materialize(m.select("rep", "y", x.alias("x"), "times", "s"), "residues")
    each = materialize(m.groupBy("rep").agg(F.sum("times").alias("n"), F.sum("s").alias("s"), F.sum(F.col("x") * F.col("times")).alias("x"), F.sum(F.col("y") * F.col("times")).alias("y")), "sizes")
    side = lambda p: each.select(F.col("rep").alias(p), *(F.col(c).alias(f"{p}_{c}") for c in ("n", "s", "x", "y")))
    joined = rows.select("src", "dst")
    for p in ("src", "dst"):
        joined = joined.join(side(p), p, "left")
        own = {"n": F.lit(1), "s": F.col(p), "x": F.pmod(F.col(p) * 31, F.lit(_MOD)), "y": F.pmod(p, F.lit(_MOD))}
        joined = joined.select(*[c for c in joined.columns if not c.startswith(f"{p}_")], *(F.coalesce(f"{p}_{k}", v).cast("decimal(38,0)" if k != "n" else "bigint").alias(f"{p}_{k}") for k, v in own.items()))
    joined = materialize(joined, "factors")
    over = F.when((F.col("src_n") == 1) & (F.col("dst_n") == 1) & (F.col("src_x") + F.col("dst_y") >= _MOD), 1).otherwise(0)
    plain = joined.agg(
        F.sum(F.col("src_n") * F.col("dst_n")).alias("pairs"), F.sum(F.col("src_s") * F.col("dst_n")).alias("a"), F.sum(F.col("src_n") * F.col("dst_s")).alias("b"),
        F.sum(F.col("src_x") * F.col("dst_n") + F.col("src_n") * F.col("dst_y")).alias("mix"), F.sum(over).alias("over"),
    )
    own = m.join(joined.where((F.col("src") == F.col("dst")) & (F.col("src_n") > 1)).select(F.col("src").alias("rep")), "rep", "left_semi")
    more = own.select("rep", "x", "y", "times").groupBy("rep").applyInArrow(lambda t: _over(*(t.column(c).to_numpy() for c in ("x", "times", "y", "times"))), "over long")
    several = joined.where((F.col("src") != F.col("dst")) & ((F.col("src_n") > 1) | (F.col("dst_n") > 1)))
    if several.limit(1).count():
        more = more.unionByName(_over_others(several, m))
    ranks = more.agg(F.sum(F.col("over").cast("decimal(38,0)")).alias("more"))
    total = plain.crossJoin(ranks)
    whole = lambda c: F.coalesce(c, F.lit(0)).cast("bigint")
    return total.select(whole(F.col("pairs")).alias("pairs"), whole(F.col("a")).alias("sum_src"), whole(F.col("b")).alias("sum_dst"), whole(F.col("mix") - _MOD * (F.col("over") + F.coalesce("more", F.lit(0)))).alias("mix"))


def _over(asked: np.ndarray, times: np.ndarray, have: np.ndarray, many: np.ndarray) -> pa.Table:
    """How many pairs of an asked residue and one of the larger side reach the modulus."""
    order = np.argsort(have, kind="stable")
    have, many = have[order], many[order]
    after = np.concatenate([np.cumsum(many[::-1])[::-1], [0]])
    n = after[np.searchsorted(have, _MOD - asked, "left")]
    if len(n) and int(after[0]) * int(times.sum()) >= 1 << 63:
        n, times = n.astype(object), times.astype(object)
    return pa.table({"over": [int(np.dot(n, times)) if len(n) else 0]})


def _over_others(several: DataFrame, m: DataFrame) -> DataFrame:
    """(over) between different components, by larger side."""
    # (large: the larger side's node, which: its role, r: a residue of the smaller side, times: how often)
    asked = []
    for small, large in (("src", "dst"), ("dst", "src")):
        smaller = F.col(f"{small}_n") < F.col(f"{large}_n") if small == "src" else (F.col("dst_n") <= F.col("src_n")) & (F.col("src_n") > 1)
        residue = "x" if small == "src" else "y"
        q = several.where(smaller).select(F.col(small).alias("rep"), F.col(large).alias("large"), F.col(f"{small}_{residue}").alias("one"))
        q = q.join(m.select("rep", residue, "times"), "rep", "left").select("large", F.lit("y" if small == "src" else "x").alias("which"), F.coalesce(residue, "one").cast("bigint").alias("r"), F.coalesce("times", F.lit(1)).alias("times"))
        asked.append(q)
    asked = asked[0].unionByName(asked[1]).groupBy("large", "which", "r").agg(F.sum("times").alias("times")).withColumn("ask", F.lit(True))
    has = m.select(F.col("rep").alias("large"), "times", F.explode(F.array(F.struct(F.lit("x").alias("which"), F.col("x").alias("r")), F.struct(F.lit("y").alias("which"), F.col("y").alias("r")))).alias("p"))
    has = has.select("large", "p.which", "p.r", "times").withColumn("ask", F.lit(False))
    both = asked.unionByName(has.join(asked.select("large", "which").distinct(), ["large", "which"], "left_semi"))

    def count(table: pa.Table) -> pa.Table:
        ask, r, times = (table.column(c).to_numpy() for c in ("ask", "r", "times"))
        return _over(r[ask], times[ask], r[~ask], times[~ask])

    return both.groupBy("large", "which").applyInArrow(count, "over long")
