"""Best-fit decreasing packing of documents into fixed-length sequences.

Lengths are integers up to the capacity, so the best-fit-decreasing packing of any corpus depends only on the number
of pieces of each length: at most ``capacity`` numbers reach the driver, however many documents there are. A segment
tree over remaining capacities finds the tightest open bin in logarithmic time; equal pieces that meet equal bins are
placed together, which gives the same bins as placing them one after another. The outcome is a short list of rules
"the pieces of length L with ranks from r on go to the bins from b on, at offset o", and every piece finds its place
by its rank within its length: a count for each task and length, a running sum, and a binary search.

Defined cases: null text is the empty text (a piece of one end id); repeated rows are packed once each; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from closurelake.llm.common import batch_of, lean
from closurelake.llm.tokens import default_path, encoded, encoder
from closurelake.runtime import materialize, ship_package

CAPACITY = 4096


class CapacityTree:
    """Open bins by remaining capacity; ``tightest(n)`` is the least capacity of n or more that any open bin has."""

    def __init__(self, capacity: int):
        self.size = 1
        while self.size <= capacity:
            self.size *= 2
        self.some = [False] * (2 * self.size)
        self.bins: list[list[tuple[int, int]]] = [[] for _ in range(capacity + 1)]  # (first bin, number of bins)

    def _mark(self, r: int) -> None:
        k = r + self.size
        self.some[k] = bool(self.bins[r])
        while k > 1:
            k //= 2
            self.some[k] = self.some[2 * k] or self.some[2 * k + 1]

    def put(self, r: int, first: int, n: int) -> None:
        self.bins[r].append((first, n))
        self._mark(r)

    def take(self, r: int) -> tuple[int, int]:
        got = self.bins[r].pop()
        self._mark(r)
        return got

    def tightest(self, n: int) -> int | None:
        k = n + self.size
        while not self.some[k]:
            while k & 1:  # up, until there is a right neighbour
                k //= 2
                if k <= 1:
                    return None
            k += 1
        while k < self.size:
            k = 2 * k if self.some[2 * k] else 2 * k + 1
        return k - self.size


def best_fit_rules(counts: dict[int, int], capacity: int = CAPACITY) -> tuple[np.ndarray, int]:
    """Rules (length, first rank, first bin, offset), sorted, and the number of bins."""
    tree, rules, bins = CapacityTree(capacity), [], 0
    for length in sorted(counts, reverse=True):
        left, rank = counts[length], 0
        while left:
            room = tree.tightest(length)
            if room is None:
                room, first, n = capacity, bins, -(-left // (capacity // length))
                bins += n
            else:
                first, n = tree.take(room)
            each = room // length  # the tightest bin is filled until the length no longer fits
            full = min(n, left // each)
            for slot in range(each) if full else ():
                rules.append((length, rank, first, capacity - room + slot * length))
                rank += full
            left -= full * each
            if full and room - each * length:
                tree.put(room - each * length, first, full)
            first, n = first + full, n - full
            if n and left:
                for slot in range(left):
                    rules.append((length, rank, first, capacity - room + slot * length))
                    rank += 1
                if room - left * length:
                    tree.put(room - left * length, first, 1)
                left, first, n = 0, first + 1, n - 1
            if n:
                tree.put(room, first, n)
    return np.array(sorted(rules), np.int64).reshape(-1, 4), bins


def cut_pieces(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Row, number, start and length of the pieces of rows of these sizes (1 or more); only longer rows are cut."""
    count = -(-sizes // capacity)
    row = np.repeat(np.arange(len(sizes)), count)
    number = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
    return row, number, number * capacity, np.minimum(capacity, sizes[row] - number * capacity)


def pieces(docs: DataFrame, tokenizer: str | None = None, end_id: int = 1, capacity: int = CAPACITY, table: dict | None = None) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every piece, with its rank among its task's pieces of that length.

    ``table``: the size of a worker's word table, as in ``encoder``: a larger one is faster and holds more memory.
    """
    path = tokenizer or default_path()
    ship_package(docs.sparkSession)

    def run(batches):
        enc, seen, part = encoder(path, **(table or {})), np.zeros(capacity + 1, np.int64), TaskContext.get().partitionId()
        for whole in batches:
            for b, ids, cut in encoded(enc, whole, 1, end_id):
                doc, piece, at, n = cut_pieces(np.diff(cut), capacity)
                first = cut[doc] + at
                wide = memoryview(ids.astype("<u4")).cast("B")
                crc = [zlib.crc32(wide[4 * x : 4 * (x + k)]) for x, k in zip(first.tolist(), n.tolist(), strict=True)]
                order = np.argsort(n, kind="stable")
                firsts = np.searchsorted(n[order], n[order])
                rank = np.empty(len(n), np.int64)
                rank[order] = np.arange(len(n)) - firsts
                yield batch_of({"doc_id": ("long", b.column(0).take(pa.array(doc))), "piece": ("int", piece.astype(np.int32)), "start": ("long", at), "length": ("long", n), "ids_crc32": ("long", crc), "part": ("int", np.full(len(n), part, np.int32)), "rank": ("long", rank + seen[n])})
                seen += np.bincount(n, minlength=capacity + 1)

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(lean(run), "doc_id long, piece int, start long, length long, ids_crc32 long, part int, rank long")


def place(cut: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Give every piece its sequence_id and offset. ``cut``: a written table as from ``pieces``."""
    spark = cut.sparkSession
    counts = materialize(cut.groupBy("part", "length").agg(F.count(F.lit(1)).alias("n")), "piece-counts")
    histogram = {r.length: r.n for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most `capacity` rows
    rules, _ = best_fit_rules(histogram, capacity)
    shared = spark.sparkContext.broadcast(rules)
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("part", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))

    def find(batches):
        rule = shared.value
        keys = rule[:, 0] << 48 | rule[:, 1]
        for b in batches:
            length, rank = (b.column(b.schema.get_field_index(c)).to_numpy() for c in ("length", "rank"))
            k = np.searchsorted(keys, length << 48 | rank, "right") - 1
            yield pa.RecordBatch.from_arrays([*b.columns[:5], pa.array(rule[k, 2] + rank - rule[k, 1]), pa.array(rule[k, 3])], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    # a row for each task and length: as many as grow with the input, so they are never broadcast
    ranked = cut.join(offsets.hint("merge"), ["part", "length"]).select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("rank") + F.col("before")).alias("rank"))
    return ranked.mapInArrow(lean(find), "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def pack(docs: DataFrame, tokenizer: str | None = None, capacity: int = CAPACITY, table: dict | None = None) -> DataFrame:
    """Pack all documents; one row a piece."""
    return place(materialize(pieces(docs, tokenizer, capacity=capacity, table=table), "pieces"), capacity)


def sequences(docs: DataFrame, placed: DataFrame, tokenizer: str | None = None, end_id: int = 1, capacity: int = CAPACITY) -> DataFrame:
    """The packed sequences themselves: sequence_id, ids (array<int>). doc_id must be unique here."""
    path = tokenizer or default_path()

    def run(batches):
        enc = encoder(path)
        for whole in batches:
            for b, ids, cut in encoded(enc, whole, 1, end_id):
                doc, piece, at, n = cut_pieces(np.diff(cut), capacity)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int32()), pa.array(ids.astype(np.int32)))
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(doc)), pa.array(piece.astype(np.int32)), lists], names=["doc_id", "piece", "ids"])

    cut = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(lean(run), "doc_id long, piece int, ids array<int>")
    joined = cut.join(placed.select("doc_id", "piece", "sequence_id", "offset"), ["doc_id", "piece"])
    return joined.groupBy("sequence_id").agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("offset", "ids"))), lambda x: x["ids"])).alias("ids"))
