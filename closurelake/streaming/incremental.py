"""Closure kept up to date under inserted and deleted arcs, as a Structured Streaming sink, and arcs out of streams."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from closurelake.algebra import REACH
from closurelake.model import ClosureOptions
from closurelake.operators.direct import _product, row_block_closure
from closurelake.operators.layout import normalise
from closurelake.operators.reach import closure_from
from closurelake.runtime import materialize, scratch


class IncrementalClosure:
    """The closure of all arcs seen so far; ``add`` joins what a batch of new arcs makes reachable.

    New pairs run over at least one new arc: with N the closure of the new arcs lifted by the known pairs around them,
    they are N, T.N, N.T and T.N.T. Batches may be repeated (a set is kept), so ``foreachBatch`` gives exact results.
    """

    def __init__(self, spark: SparkSession, arcs: DataFrame | None = None):
        self.spark, self.pairs, self.batches = spark, None, 0
        self.arcs: DataFrame | None = None
        if arcs is not None:
            self.add(arcs)

    def add(self, arcs: DataFrame) -> DataFrame:
        """Returns the pairs that are new."""
        fresh = materialize(normalise(arcs, "src", "dst", None, REACH), "new-arcs")
        o = ClosureOptions()
        self.arcs = fresh if self.arcs is None else self.arcs.unionByName(fresh)
        if self.batches % 8 == 7:
            self.arcs = materialize(self.arcs.distinct(), "all-arcs")
        if self.pairs is None:
            self.pairs = materialize(row_block_closure(fresh).pairs, "closure")
            self.batches += 1
            return self.pairs
        known = self.pairs
        fresh = materialize(fresh.join(known, ["src", "dst"], "left_anti"), "new-arcs")
        if fresh.limit(1).count():
            # between the ends of new arcs, known pairs and new arcs make a small graph
            heads, tails = fresh.select(F.col("src").alias("dst")).distinct(), fresh.select(F.col("dst").alias("src")).distinct()
            bridges = known.join(tails, "src", "left_semi").join(heads, "dst", "left_semi").select("src", "dst")
            small = materialize(row_block_closure(fresh.unionByName(bridges)).pairs, "small")
            starts, ends = fresh.select("src").distinct(), fresh.select("dst").distinct()
            core = small.join(starts, "src", "left_semi").join(ends, "dst", "left_semi")
            left = core.unionByName(_product(known.join(starts.select(F.col("src").alias("dst")), "dst", "left_semi").select("src", "dst"), core, o)).distinct()
            left = materialize(left, "left")
            grown = left.unionByName(_product(left, known.join(ends.select(F.col("dst").alias("src")), "src", "left_semi").select("src", "dst"), o)).distinct()
            new = materialize(grown.join(known, ["src", "dst"], "left_anti"), "new-pairs")
        else:
            new = known.limit(0)
        self.pairs = materialize(known.unionByName(new), "closure") if self.batches % 8 == 7 else known.unionByName(new)
        self.batches += 1
        return new

    def remove(self, arcs: DataFrame) -> DataFrame:
        """Take arcs away. The lists of sources that reach one of them are made anew; all others stay. Returns these sources."""
        gone = materialize(normalise(arcs, "src", "dst", None, REACH), "gone-arcs")
        if self.pairs is None:
            return gone.select("src").limit(0)
        tails = gone.select("src").distinct()
        reached = self.pairs.join(tails.select(F.col("src").alias("dst")), "dst", "left_semi").select("src")
        touched = materialize(reached.unionByName(tails).distinct(), "touched-sources")
        self.arcs = materialize(self.arcs.distinct().join(gone, ["src", "dst"], "left_anti"), "all-arcs")
        anew = closure_from(self.arcs, touched)
        self.pairs = materialize(self.pairs.join(touched, "src", "left_anti").select("src", "dst").unionByName(anew.select("src", "dst")), "closure")
        return touched

    def run(self, stream: DataFrame):
        """Start the streaming query; ``stream`` has columns src, dst."""
        return stream.writeStream.foreachBatch(lambda batch, _: self.add(batch)).option("checkpointLocation", scratch(self.spark, "stream")).trigger(availableNow=True).start()


def count_late(stream: DataFrame, time: str, delay: str, window: str, keys: list[str]) -> DataFrame:
    """Windowed counts under a watermark; rows later than ``delay`` do not count."""
    return stream.withWatermark(time, delay).groupBy(F.window(time, window), *keys).agg(F.count(F.lit(1)).alias("n"))


def unique_arcs(stream: DataFrame, time: str, delay: str) -> DataFrame:
    """Arcs (src, dst) of a stream once each, as far as the watermark remembers them."""
    return stream.withWatermark(time, delay).dropDuplicatesWithinWatermark(["src", "dst"])


def successor_arcs(stream: DataFrame, key: str, time: str, node: str) -> DataFrame:
    """Arcs from each row to the next one of its key, over all batches; the state of a key is its last row.

    A row that arrives after a later one of its key makes no arc: it comes out with a null ``src`` and ``late`` true.
    """
    types = {f.name: f.dataType.simpleString() for f in stream.schema}

    def step(own, frames, state: GroupState):
        rows = pd.concat(list(frames)).sort_values([time, node], kind="stable")
        last = state.get if state.exists else (None, None)
        out = []
        for at, n in zip(rows[time], rows[node], strict=True):
            at, n = pd.Timestamp(at).value, int(n)
            if last[0] is not None and (at, n) <= last:
                out.append((None, n, True))
                continue
            if last[0] is not None:
                out.append((last[1], n, False))
            last = (at, n)
        state.update(last)
        yield pd.DataFrame(out, columns=["src", "dst", "late"]).astype({"src": "Int64", "dst": "int64", "late": "bool"})

    if types[node] not in ("bigint", "int"):
        raise ValueError("number the nodes first: the state of a key is two integers")
    rows = stream.select(key, F.col(time).cast("timestamp").alias(time), F.col(node).cast("bigint").alias(node))
    return rows.groupBy(key).applyInPandasWithState(step, "src bigint, dst bigint, late boolean", "at bigint, node bigint", "append", GroupStateTimeout.NoTimeout)


def windowed_closure(rows: DataFrame, key: str, time: str, node: str, window: str) -> DataFrame:
    """(window_start, src, dst): the closure of the successor arcs inside each tumbling window; nodes are rows of one window."""
    placed = rows.select(F.window(F.col(time).cast("timestamp"), window).start.alias("window_start"), key, F.col(time).alias("at"), F.col(node).alias("src"))
    w = Window.partitionBy("window_start", key).orderBy("at", "src")
    arcs = materialize(placed.withColumn("dst", F.lead("src").over(w)).where("dst is not null").select("window_start", "src", "dst"), "window-arcs")
    pairs = row_block_closure(arcs).pairs
    return pairs.join(placed.select("window_start", "src"), "src").select("window_start", "src", "dst")
