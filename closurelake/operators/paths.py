"""The paths behind witnessed values: a pair's path is that of its two halves at the witness, down to arcs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closurelake.runtime import materialize

ROUNDS_A_JOB = 8


def expand_paths(witnessed: DataFrame, wanted: DataFrame) -> DataFrame:
    """(src, dst, path) of the ``wanted`` pairs. ``witnessed``: src, dst, via of a closure with a witness.

    Every round replaces each open segment by its halves, so it takes as many rounds as the halving is deep. A
    segment's place is the list of turns that led to it, so the parts of a path sort into order.
    """
    via = witnessed.select(F.col("src").alias("a"), F.col("dst").alias("b"), "via")
    start = wanted.select("src", "dst").distinct().select("src", "dst", F.col("src").alias("a"), F.col("dst").alias("b"), F.lit("").alias("place"))
    now = materialize(start.join(via, ["a", "b"]), "segments")
    while now.where("via is not null").limit(1).count():
        for _ in range(ROUNDS_A_JOB):
            whole = F.struct("a", "b", "place")
            halves = F.array(F.struct("a", F.col("via").alias("b"), F.concat("place", F.lit("0")).alias("place")), F.struct(F.col("via").alias("a"), "b", F.concat("place", F.lit("1")).alias("place")))
            now = now.withColumn("s", F.explode(F.when(F.col("via").isNull(), F.array(whole)).otherwise(halves))).select("src", "dst", "s.a", "s.b", "s.place").join(via, ["a", "b"])
        now = materialize(now, "segments")
    steps = F.transform(F.array_sort(F.collect_list(F.struct("place", "b"))), lambda s: s["b"])
    return now.groupBy("src", "dst").agg(F.concat(F.array("src"), steps).alias("path"))
