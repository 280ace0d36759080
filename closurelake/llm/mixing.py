"""Mixing sources to target weights with a multivariate-hypergeometric splitting tree.

Sizes are words. A source's documents are dealt by a hash to blocks of about ``block_words`` words, and its blocks have
places in a pseudo-random permutation. A target asks for a number of blocks (whole passes over the source, and the first
places of one more, the last of them cut at the exact word): the source's quota. A binary tree deals all quotas to the
output shards: a node splits its exact quotas between its halves by a multivariate-hypergeometric draw, seeded by the
node, so that any task can follow the path to any shard, and a leaf's quota is a disjoint range of the source's places.
A document is taken as often as the tree has a leaf for its block; inside a shard rows are shuffled by a hash. Reruns
agree.

Only a row a source reaches the driver. Documents find their decision by comparing themselves with the border document
of their source, so nothing wider than ids and sizes is shuffled to decide, and a source of any size is summed in parts.

Defined cases: null text has size 0 and is not taken by ``takes``; a null source is a source, the last; a null doc_id is
below every other in ties of the hash; rows equal in doc_id and size share what is taken at the border evenly; an empty
table gives no rows; other columns are carried by ``mix`` and ignored by ``takes``.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from closurelake.llm.common import batch_of, free_words, lean, mix64, slices, word_counts
from closurelake.operators.skew import join_groups
from closurelake.runtime import materialize, ship_package, shuffle_width

WEIGHTS = (5, 2, 1)
SHARE = 1.5
MOST = 2.0
BLOCK_WORDS = 1 << 16
SHARD_BLOCKS = 64
SEED = 7
_LOWEST = -(1 << 63)
NODES = 1 << 14  # nodes of the tree that a task keeps
STRIDE = 4096  # places that are summed together first
PLAN = "k string, sid int, n long, source_size long, target double, passes long, blocks long, edge_place long, edge_h double, edge_id long, edge_size long, part long, drawn long"


def targets(sizes: list[int], weights: list[float], share: float = SHARE, most: float = MOST) -> list[float]:
    """Words for each source: ``share`` of all words by weight, none above ``most`` times its size, the excess reshared."""
    left, goal, open_ = share * sum(sizes), [0.0] * len(sizes), list(range(len(sizes)))
    while open_:
        rate = left / sum(weights[i] for i in open_)
        above = [i for i in open_ if rate * weights[i] > most * sizes[i]]
        if not above:
            for i in open_:
                goal[i] = rate * weights[i]
            break
        for i in above:
            goal[i] = most * sizes[i]
            left -= goal[i]
        open_ = [i for i in open_ if i not in set(above)]
        left = max(left, 0.0)
    return goal


class SplittingTree:
    """Exact block quotas of every shard; nodes are drawn when first needed."""

    def __init__(self, quota: list[int], shards: int, seed: int = SEED):
        self.quota, self.shards, self.seed, self.total = np.array(quota, np.int64), shards, seed, int(sum(quota))
        self.drawn: dict[tuple[int, int], np.ndarray] = {}

    def blocks_before(self, shard: int) -> int:
        return self.total * shard // self.shards

    def left(self, low: int, high: int, quota: np.ndarray) -> np.ndarray:
        """What the left half of shards [low, high) gets of ``quota``."""
        if (low, high) not in self.drawn:
            if len(self.drawn) >= NODES:
                self.drawn.clear()
            n = self.blocks_before((low + high) // 2) - self.blocks_before(low)
            rng = np.random.default_rng([self.seed, low, high])
            got, rest, ask = np.zeros_like(quota), int(quota.sum()), n
            for s in np.flatnonzero(quota):  # marginals: each source in turn against all that follow
                rest -= int(quota[s])
                got[s] = rng.hypergeometric(int(quota[s]), rest, ask) if ask and rest else min(ask, int(quota[s]))
                ask -= int(got[s])
            self.drawn[low, high] = got
        return self.drawn[low, high]

    def leaves(self) -> np.ndarray:
        """Quotas of all shards, a row each."""
        out = np.zeros((self.shards, len(self.quota)), np.int64)

        def go(low: int, high: int, quota: np.ndarray) -> None:
            if high - low == 1:
                out[low] = quota
                return
            mine = self.left(low, high, quota)
            go(low, (low + high) // 2, mine)
            go((low + high) // 2, high, quota - mine)

        go(0, self.shards, self.quota)
        return out

    def shard_of(self, source: np.ndarray, place: np.ndarray) -> np.ndarray:
        """The shard whose range of its source's permuted blocks holds ``place``."""
        out = np.zeros(len(source), np.int64)

        def go(low: int, high: int, quota: np.ndarray, at: np.ndarray, p: np.ndarray) -> None:
            if not len(at):
                return
            if high - low == 1:
                out[at] = low
                return
            mine = self.left(low, high, quota)
            here = p < mine[source[at]]
            go(low, (low + high) // 2, mine, at[here], p[here])
            go((low + high) // 2, high, quota - mine, at[~here], p[~here] - mine[source[at[~here]]])

        go(0, self.shards, self.quota, np.arange(len(source)), place.copy())
        return out


def permuted(x: np.ndarray, n: np.ndarray, key: np.ndarray, seed: int = SEED) -> np.ndarray:
    """A pseudo-random permutation of 0..n-1 applied to x: four Feistel rounds, walked back into range."""
    half = np.maximum(1, (np.ceil(np.log2(np.maximum(n, 2))).astype(np.int64) + 1) // 2).astype(np.uint64)
    mask = (np.uint64(1) << half) - np.uint64(1)
    out, open_ = x.astype(np.uint64), np.ones(len(x), np.bool_)
    while open_.any():
        a, b = out[open_] >> half[open_], out[open_] & mask[open_]
        for turn in range(4):
            with np.errstate(over="ignore"):
                a, b = b, a ^ (mix64(b + key[open_].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed * 4 + turn + 1)) & mask[open_])
        out[open_] = a << half[open_] | b
        open_ = out >= n.astype(np.uint64)
    return out.astype(np.int64)


def sizes(docs: DataFrame) -> DataFrame:
    """doc_id, k (the source as a key that is never null), h (the place in the order, 0 to 1), size in words."""

    def run(batches):
        free_words()
        for b in batches:
            count = [word_counts(part.column(3)) for part in slices(b, 3)]
            yield pa.RecordBatch.from_arrays([*b.columns[:3], pa.array(np.concatenate(count) if count else [], pa.int64())], names=["doc_id", "k", "h", "size"])

    ship_package(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long"), _key().alias("k"), _place().alias("h"), F.col("text").cast("string")).mapInArrow(lean(run), "doc_id long, k string, h double, size long")


def _key():
    return F.coalesce(F.concat(F.lit("s"), F.col("source").cast("string")), F.lit("n"))


def _place():
    return F.shiftrightunsigned(F.xxhash64(F.col("doc_id").cast("long"), F.col("source").cast("string"), F.lit(SEED)), 11) * F.lit(2.0**-53)


def _placed(rows: DataFrame) -> DataFrame:
    """Append ``place``, where the block of a document stands among its source's; columns h, blocks and sid."""

    def run(batches):
        for b in batches:
            h, n, sid = (b.column(b.schema.get_field_index(c)).to_numpy() for c in ("h", "blocks", "sid"))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(places(h, n, sid.astype(np.int64)))], names=[*b.schema.names, "place"])

    return rows.mapInArrow(lean(run), type(rows.schema)(rows.schema.fields[:]).add("place", "long"))


def places(h: np.ndarray, blocks: np.ndarray, sid: np.ndarray) -> np.ndarray:
    return permuted(np.minimum(np.floor(h * blocks).astype(np.int64), blocks - 1), blocks, sid) if len(h) else np.zeros(0, np.int64)


def plan(narrow: DataFrame, weights: tuple = WEIGHTS, share: float = SHARE, most: float = MOST, block_words: int = BLOCK_WORDS, shard_blocks: int = SHARD_BLOCKS) -> tuple[list[tuple], SplittingTree]:
    """A tuple a source, see ``PLAN``: k, sid, n, source_size, target, passes, blocks, border (place, h, id, size), part, drawn blocks."""
    spark = narrow.sparkSession
    totals = sorted((tuple(r) for r in narrow.groupBy("k").agg(F.sum("size"), F.count(F.lit(1))).collect()), key=lambda r: (r[0] == "n", r[0]))
    goal = targets([r[1] for r in totals], [weights[i % len(weights)] for i in range(len(totals))], share, most)
    rows = []
    for sid, ((k, size, n), t) in enumerate(zip(totals, goal, strict=True)):
        passes, rest = divmod(round(t), size) if size else (0, 0)
        rows.append((k, sid, n, size, t, passes, rest, max(1, round(size / block_words))))
    known = spark.createDataFrame(rows, "k string, sid int, n long, source_size long, target double, passes long, rest long, blocks long")
    total = sum(r[2] for r in totals)
    asked = known.where("rest > 0").select("k", "n", "sid", "rest", "blocks")
    placed = _placed(join_groups(narrow.where("size > 0"), asked, "k", total, "n", outer=False))
    by_place = materialize(placed.groupBy("k", "rest", "place").agg(F.sum("size").alias("size")), "block-sizes")

    def border(sums: DataFrame, by: str, order: str, rest: str) -> DataFrame:
        upto = F.sum("size").over(Window.partitionBy(*by.split()).orderBy(order))
        return sums.withColumn("upto", upto).where(f"upto >= {rest} and upto - size < {rest}")

    # first the stride of places that the quota ends in, then the place, then the document
    strides = by_place.groupBy("k", "rest", F.floor(F.col("place") / STRIDE).alias("stride")).agg(F.sum("size").alias("size"))
    stride = border(strides, "k", "stride", "rest").select("k", "stride", (F.col("rest") - F.col("upto") + F.col("size")).alias("left"))
    inner = by_place.withColumn("stride", F.floor(F.col("place") / STRIDE)).join(F.broadcast(stride), ["k", "stride"])  # a row a source
    place = border(inner, "k", "place", "left").select("k", "place", (F.col("left") - F.col("upto") + F.col("size")).alias("left"))
    inside = placed.join(F.broadcast(place), ["k", "place"])
    ties = inside.groupBy("k", "place", "left", "h", F.coalesce("doc_id", F.lit(_LOWEST)).alias("id"), "size").agg(F.count(F.lit(1)).alias("same"))
    run = F.sum(F.col("size") * F.col("same")).over(Window.partitionBy("k").orderBy("h", "id", "size").rowsBetween(Window.unboundedPreceding, 0))
    edge = ties.withColumn("upto", run).where("upto >= left and upto - size * same < left")
    edges = {r.k: r for r in edge.select("k", "place", "h", "id", "size", F.floor((F.col("left") - F.col("upto") + F.col("size") * F.col("same")) / F.col("same")).cast("long").alias("part")).collect()}
    full, quota = [], []
    for r in rows:
        e = edges.get(r[0])
        drawn = r[5] * r[7] + (e.place + 1 if e else 0)
        quota.append(drawn)
        full.append((*r[:6], r[7], e.place if e else -1, e.h if e else -1.0, e.id if e else _LOWEST, e.size if e else -1, e.part if e else 0, drawn))
    return full, SplittingTree(quota, max(1, math.ceil(sum(quota) / shard_blocks)))


class Dealer:
    """What the mix takes of each document, and the shards where it goes."""

    def __init__(self, sources: list[tuple], tree: SplittingTree):
        self.tree, self.number = tree, {r[0]: i for i, r in enumerate(sources)}
        columns = list(zip(*sources, strict=True))[5:] if sources else [()] * 8
        self.passes, self.blocks, self.edge_place, self.edge_h, self.edge_id, self.edge_size, self.part, self.drawn = (np.array(c) for c in columns)

    def draws(self, sid: np.ndarray, h: np.ndarray, ids: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(place, words): where each document's block stands, and the words taken of it beyond whole passes.

        A place that the quota reaches in its last pass is taken once more, its last one up to the border document.
        """
        place = places(h, self.blocks[sid], sid)
        reached = place + self.passes[sid] * self.blocks[sid] < self.drawn[sid]
        last = reached & (place == self.edge_place[sid])
        tie = h == self.edge_h[sid]
        before = (h < self.edge_h[sid]) | (tie & ((ids < self.edge_id[sid]) | ((ids == self.edge_id[sid]) & (size < self.edge_size[sid]))))
        own = tie & (ids == self.edge_id[sid]) & (size == self.edge_size[sid])
        return place, np.where(reached & (~last | before), size, np.where(last & own, self.part[sid], 0))

    def shards(self, sid: np.ndarray, place: np.ndarray, turn: np.ndarray) -> np.ndarray:
        """The leaf that holds the place in this pass."""
        at = np.minimum(place + turn * self.blocks[sid], np.maximum(self.drawn[sid] - 1, 0))
        out = np.zeros(len(sid), np.int64)
        some = self.drawn[sid] > 0
        out[some] = self.tree.shard_of(sid[some], at[some])
        return out


def takes(docs: DataFrame, **options) -> DataFrame:
    """doc_id, size, source_size, target, taken, and the shard of the document's first taken block."""
    narrow = materialize(sizes(docs), "sizes")
    sources, tree = plan(narrow, **options)
    shared = docs.sparkSession.sparkContext.broadcast(Dealer(sources, tree))
    size_of, target_of = [r[3] for r in sources], [r[4] for r in sources]

    def run(batches):
        dealer = shared.value
        for b in batches:
            sid = np.array([dealer.number[k] for k in b.column(1).to_pylist()], np.int64)
            h, size, ids = b.column(2).to_numpy(), b.column(3).to_numpy(), b.column(0).fill_null(_LOWEST).to_numpy()
            if not len(sid):
                continue
            place, more = dealer.draws(sid, h, ids, size)
            taken = dealer.passes[sid] * size + more
            shard = dealer.shards(sid, place, np.where(dealer.passes[sid] > 0, 0, dealer.passes[sid]))
            yield batch_of({"doc_id": ("long", b.column(0)), "size": ("long", size), "source_size": ("long", np.array(size_of)[sid]), "target": ("double", np.array(target_of)[sid]), "taken": ("long", taken), "shard": ("long", pa.array(shard, pa.int64(), mask=taken == 0))})

    return narrow.mapInArrow(lean(run), "doc_id long, size long, source_size long, target double, taken long, shard long")


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed documents, repeated as often as the mix takes them, whole; shard by shard, shuffled inside each.

    The plan (a row a source, as on the driver) goes to every task, so texts move once, to their shards.
    """
    shared = docs.sparkSession.sparkContext.broadcast(Dealer(*plan(materialize(sizes(docs), "sizes"), **options)))
    columns = len(docs.columns)
    text = [c.lower() for c in docs.columns].index("text")

    def deal(batches):
        free_words()
        dealer = shared.value
        for whole in batches:
            for b in slices(whole, text):
                own, h, names = b.columns[columns:]
                s = np.array([dealer.number[k] for k in own.to_pylist()], np.int64)
                h, name = h.to_numpy(), names.fill_null(_LOWEST).to_numpy()
                size = word_counts(b.column(text).cast(pa.string()))
                place, more = dealer.draws(s, h, name, size)
                copies = np.where(size == 0, 1, dealer.passes[s] + (2 * more >= size))
                at = np.repeat(np.arange(len(s)), copies)
                if not len(at):
                    continue
                copy = np.arange(len(at)) - np.repeat(np.cumsum(copies) - copies, copies)
                shard = dealer.shards(s[at], place[at], copy)
                order = mix64(h[at].view(np.uint64) + copy.astype(np.uint64)).view(np.int64)
                yield pa.RecordBatch.from_arrays([*(c.take(pa.array(at)) for c in b.columns[:columns]), pa.array(shard), pa.array(order)], names=[*hidden.values(), "__shard", "__order"])

    hidden = {c: f"__d{i}" for i, c in enumerate(docs.columns)}
    rows = docs.select(*(F.col(c).alias(h) for c, h in hidden.items()), _key().alias("__k"), _place().alias("__h"), F.col("doc_id").cast("long").alias("__id"))
    schema = type(rows.schema)(rows.schema.fields[:columns]).add("__shard", "long").add("__order", "long")
    dealt = rows.mapInArrow(lean(deal), schema).repartition(shuffle_width(docs.sparkSession), "__shard").sortWithinPartitions("__shard", "__order")
    return dealt.select(*(F.col(h).alias(c) for c, h in hidden.items()))
