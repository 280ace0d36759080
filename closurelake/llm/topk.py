"""Exact top-k by inner product over vector-approximation files.

The index has two parts. Approximations: a row a block of vectors, with the number of the cell that each component falls
into (``CELLS`` cells of equal width a dimension and block), their ids, and the name of the block's exact file. Exact
vectors: a file of integers a block, in the shared folder, of which only rows that are needed are read, by range.

For a block the cells bound every inner product from both sides with one matrix product. A query's candidates are the
vectors whose upper bound reaches the k-th largest lower bound or the k-th exact score so far; their exact vectors are
read in the order of upper bounds until the k-th score exceeds the next bound. Each task keeps the best k of its blocks
for every query, and these are merged. Queries go out in rounds of at most ``query_bytes``, each of which scans the
approximations once.

Defined cases: a row takes no part if its vec_id or vector is null or a component is null or not finite; vectors of
different lengths are never compared; rows with the query's vec_id are its own; a vec_id asks once, with the first of
its vectors in order of their values; components and scores beyond 62 bits are an error; an empty table gives no rows;
other columns are ignored.
"""

from __future__ import annotations

import math
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.fs
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from closurelake.llm.common import batch_of
from closurelake.runtime import materialize, scratch, ship_package

BLOCK = 4096
CELLS = 32
SCALE = 256.0
READ = 4096  # vectors with no more bytes between them are read at once
_INDEX = "dim int, n int, ids binary, file string, cells binary, low binary, step binary"


def whole_vectors(column: pa.Array) -> list[tuple[np.ndarray, np.ndarray]]:
    """(positions, integer matrix) for each vector length among the usable rows."""
    lengths = pc.list_value_length(column)
    n = pc.fill_null(lengths, 0).to_numpy(zero_copy_only=False).astype(np.int64)
    there = lengths.is_valid().to_numpy(zero_copy_only=False)
    flat = column.flatten().cast(pa.float64()).to_numpy(zero_copy_only=False)
    first = np.cumsum(n) - n
    out = []
    for d in np.unique(n[there]):
        at = np.flatnonzero(there & (n == d))
        x = flat[first[at][:, None] + np.arange(d)]
        fine = np.isfinite(x).all(1)
        whole = np.floor(x[fine] * SCALE)
        if whole.size and d * float(np.abs(whole).max()) ** 2 >= 2.0**62:
            raise OverflowError("inner products beyond 62 bits")
        out.append((at[fine], whole.astype(np.int64)))
    return out


class ExactRows:
    """The exact vectors of a block of ``n`` in its file: each is read at most once, and only if it is asked for."""

    def __init__(self, store, path: str, n: int, d: int):
        self.store, self.path, self.width, self.source = store, path, 8 * d, None
        self.held, self.there = np.zeros((n, d), np.int64), np.zeros(n, np.bool_)

    @property
    def read(self) -> int:
        return int(self.there.sum())

    def rows(self, at: np.ndarray) -> np.ndarray:
        """The vectors at these places: new ones that stand near one another by one read."""
        new = np.sort(at[~self.there[at]])
        if len(new) and self.width:
            if self.source is None:
                self.source = self.store.open_input_file(self.path)
            cuts = np.flatnonzero(np.diff(new) * self.width > READ) + 1
            for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), len(new)], strict=True):
                low, high = int(new[a]), int(new[b - 1]) + 1
                self.held[low:high] = np.frombuffer(self.source.read_at((high - low) * self.width, low * self.width), "<i8").reshape(high - low, -1)
                self.there[low:high] = True
        return self.held[at]

    def close(self) -> None:
        if self.source is not None:
            self.source.close()


def approximate(x: np.ndarray, cells: int = CELLS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Cell numbers, and the lowest value and width of the cells of each dimension."""
    low = x.min(0) if len(x) else np.zeros(x.shape[1], np.int64)
    step = (x.max(0) - low) // cells + 1 if len(x) else np.ones(x.shape[1], np.int64)
    return ((x - low) // step).astype(np.uint8), low, step


def build_index(vectors: DataFrame, base: str, id_column: str = "vec_id", vector: str = "embedding", block: int = BLOCK) -> DataFrame:
    """A row a block of vectors of one length; their exact values go to files under the URI ``base``.

    A file is named in the index only if its task has ended well, so those of repeated attempts are never read.
    """

    def run(batches):
        held: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}

        def rows(d: int, last: bool):
            ids, x = (np.concatenate(c) for c in zip(*held[d], strict=True))
            end = len(ids) if last else len(ids) // block * block
            for i in range(0, end, block):
                own = x[i : min(end, i + block)]
                cells, low, step = approximate(own)
                store, root = pa.fs.FileSystem.from_uri(base)
                store.create_dir(root, recursive=True)
                name = f"{uuid.uuid4().hex}.vectors"
                with store.open_output_stream(f"{root}/{name}") as sink:
                    sink.write(own.astype("<i8").tobytes())
                yield batch_of({"dim": ("int", [d]), "n": ("int", [len(own)]), "ids": ("binary", [ids[i : i + len(own)].tobytes()]), "file": ("string", [name]), "cells": ("binary", [cells.tobytes()]), "low": ("binary", [low.tobytes()]), "step": ("binary", [step.tobytes()])})
            held[d] = [(ids[end:], x[end:])]

        for b in batches:
            names = b.column(0).to_numpy(zero_copy_only=False)
            for at, x in whole_vectors(b.column(1)):
                if len(at):
                    d = x.shape[1]
                    held.setdefault(d, []).append((names[at].astype(np.int64), x))
                    if sum(len(i) for i, _ in held[d]) >= block:
                        yield from rows(d, False)
        for d in list(held):
            if sum(len(i) for i, _ in held[d]):
                yield from rows(d, True)

    ship_package(vectors.sparkSession)
    usable = vectors.select(F.col(id_column).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v")).where("id is not null and v is not null")
    return materialize(usable.mapInArrow(run, _INDEX), "vector-index")


class Best:
    """The k best (score, id) of each query so far; unfilled places have the lowest score."""

    def __init__(self, queries: int, k: int):
        self.k = k
        self.score = np.full((queries, k), -np.iinfo(np.int64).max)
        self.id = np.full((queries, k), np.iinfo(np.int64).max)

    def merge(self, q: int, score: np.ndarray, ids: np.ndarray) -> None:
        s, i = np.concatenate([self.score[q], score]), np.concatenate([self.id[q], ids])
        order = np.lexsort((i, -s))[: self.k]
        self.score[q], self.id[q] = s[order], i[order]


def search_block(best: Best, own: np.ndarray, q: np.ndarray, ids: np.ndarray, exact: ExactRows, cells: np.ndarray, low: np.ndarray, step: np.ndarray) -> None:
    """Advance ``best`` by one block: bounds from cells, then exact vectors in order of upper bound."""
    k, qf = best.k, q.astype(np.float64)
    width = np.abs(qf) @ (step - 1).astype(np.float64)
    upper = (qf * step) @ cells.T.astype(np.float64) + (qf @ low.astype(np.float64) + np.maximum(qf, 0) @ (step - 1).astype(np.float64))[:, None]
    upper[own[:, None] == ids[None, :]] = -np.inf
    slack = np.abs(upper).max(initial=1, where=np.isfinite(upper)) * 1e-12
    known = best.score[:, k - 1].astype(np.float64)
    if len(ids) > k:
        known = np.maximum(known, np.partition(upper, len(ids) - k, axis=1)[:, len(ids) - k] - width - slack)
    for r in range(len(q)):
        at = np.flatnonzero((upper[r] >= known[r] - slack) & (upper[r] > -np.inf))
        at = at[np.argsort(-upper[r][at], kind="stable")]
        for i in range(0, len(at), 256):
            if i and best.score[r, k - 1] > upper[r, at[i]] + slack:
                break
            part = at[i : i + 256]
            best.merge(r, exact.rows(part) @ q[r], ids[part])


def top_k(vectors: DataFrame, is_query: Column, k: int = 5, id_column: str = "vec_id", vector: str = "embedding", query_bytes: int = 16 << 20) -> DataFrame:
    """query_id, rank, id and score of each query's k highest inner products, ties to the smaller id."""
    spark = vectors.sparkSession
    base = scratch(spark, "vectors")
    index = build_index(vectors, base, id_column, vector)

    def scaled(batches):
        for b in batches:
            for at, x in whole_vectors(b.column(1)):
                if len(at):
                    yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at)), pa.array(list(x), pa.list_(pa.int64()))], names=["id", "v"])

    asked = vectors.where(is_query).select(F.col(id_column).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v")).where("id is not null and v is not null")
    queries = materialize(asked.mapInArrow(scaled, "id long, v array<long>").groupBy("id").agg(F.min("v").alias("v")), "queries")
    cost = queries.agg(F.sum(F.size("v") * 8 + 16)).first()[0] or 0
    rounds = max(1, math.ceil(cost / query_bytes))
    found = None
    for turn in range(rounds):
        rows = queries.where(F.pmod(F.xxhash64("id"), F.lit(rounds)) == turn).collect()  # about query_bytes
        by_dim: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for d in {len(r.v) for r in rows}:
            own = [r for r in rows if len(r.v) == d]
            by_dim[d] = np.array([r.id for r in own], np.int64), np.array([r.v for r in own], np.int64).reshape(len(own), d)
        shared = spark.sparkContext.broadcast(by_dim)

        def run(batches, shared=shared):
            best: dict[int, Best] = {}
            store, root = pa.fs.FileSystem.from_uri(base)
            for b in batches:
                for d, n, ids, name, *parts in zip(*(b.column(i).to_pylist() for i in range(7)), strict=True):
                    if d not in shared.value:
                        continue
                    own, q = shared.value[d]
                    state = best.setdefault(d, Best(len(own), k))
                    ids, cells, low, step = (np.frombuffer(p, t) for p, t in zip((ids, *parts), ("<i8", "u1", "<i8", "<i8"), strict=True))
                    exact = ExactRows(store, f"{root}/{name}", n, d)
                    for i in range(0, len(own), 512):
                        view = Best(0, k)
                        view.score, view.id = state.score[i : i + 512], state.id[i : i + 512]
                        search_block(view, own[i : i + 512], q[i : i + 512], ids, exact, cells.reshape(n, d), low, step)
                    exact.close()
            for d, state in best.items():
                at = np.argwhere(state.id < np.iinfo(np.int64).max)
                if len(at):
                    r, c = at[:, 0], at[:, 1]
                    yield batch_of({"query_id": ("long", shared.value[d][0][r]), "id": ("long", state.id[r, c]), "score": ("long", state.score[r, c])})

        part = index.mapInArrow(run, "query_id long, id long, score long")
        part = part if rounds == 1 else materialize(part, "round")
        found = part if found is None else found.unionByName(part)
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "id")
    ranked = found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", F.col("id").alias(id_column), "score")
