"""SimHash near-dedup with bit-sliced comparison of 64-bit fingerprints.

Candidates: two fingerprints within ``radius`` bits agree on at least ``blocks - radius`` of any ``blocks`` bit blocks,
so they meet under one of the keys made of that many blocks; the number of blocks follows the number of distinct
fingerprints by a cost estimate. Inside a group of equal key the fingerprints' bit planes are stored vertically, and
one operation on 64-bit words advances 64 comparisons: differing bits are added into carry-save counters, and words of
which all comparisons exceed the radius are abandoned. Small groups are compared at all distances d along the sorted
run, many groups at once; large ones by spreading from a member to those not yet reached, so that a dense group costs
its size and not its square. Only a star of each group's components leaves a task; alternating stars join them.

Defined cases: null text is the empty text (fingerprint zero, linked like any other); rows of equal text are linked;
a null doc_id never names a component that has another doc_id; an empty table gives no rows; ``drop_near_copies``
keeps a row without doc_id, and one of rows that repeat in doc_id and text; other columns are carried or ignored.
"""

from __future__ import annotations

from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closurelake.llm.common import LOWER, _stream, as_bytes, batch_of, buffers, free_words, lean, mix64, slices, word_hashes, word_spans
from closurelake.operators.components import component_labels
from closurelake.operators.skew import join_groups
from closurelake.runtime import materialize, ship_package, shuffle_width

SHINGLE = 4
SEED = 42
RADIUS = 4
LARGE = 2048
#: of the comparison by shingles: words of a shingle, Jaccard similarity, 64-bit words of a fingerprint, least hashes kept
WIDTH, SIMILARITY, WORDS, KEYS = 5, 0.8, 8, 24
TINY = 8  # smaller sets are compared by their shingles without a look at fingerprints
HOT, BLOCK = 1024, 4096
FILTER_BYTES = 64 << 20
_ALL = np.uint64(0xFFFFFFFFFFFFFFFF)
_TURN = _stream(16, 1 << 40) | np.uint64(1)


def fingerprint(text: bytes, width: int = SHINGLE) -> int:
    """The SimHash of a whole text, as a signed 64-bit integer."""
    words = text.translate(LOWER).split()
    if not words:
        return 0
    joined = b" ".join(words)
    lengths = np.fromiter(map(len, words), np.int64, len(words))
    ends = np.cumsum(lengths + 1) - 1
    starts = ends - lengths
    w = min(width, len(words))
    hashed = xxhash.xxh64_intdigest
    ones, n = np.zeros(64, np.int64), len(words) - w + 1
    spans = zip(starts[:n].tolist(), ends[w - 1 :].tolist(), strict=True)
    for at in range(0, n, 1 << 16):
        h = np.array([hashed(joined[a:b], SEED) for (a, b), _ in zip(spans, range(min(1 << 16, n - at)), strict=False)] if n - at > 1 << 16 else [hashed(joined[a:b], SEED) for a, b in spans], np.uint64)
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    bits = np.packbits(2 * ones > n, bitorder="little")
    return int(bits.view("<i8")[0])


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, text_hash, fp of every document."""

    def run(batches):
        free_words()
        for b in batches:
            yield batch_of({"doc_id": ("long", b.column(0)), "text_hash": ("long", b.column(2)), "fp": ("long", [fingerprint(x) for x in as_bytes(b.column(1))])})

    ship_package(docs.sparkSession)
    text = F.col("text").cast("string")
    return docs.select(F.col("doc_id").cast("long"), text, F.xxhash64(text).alias("h")).mapInArrow(lean(run), "doc_id long, text_hash long, fp long")


class Counters:
    """Carry-save counters of differing bits, one lane a comparison, 64 lanes a word; past the top they stick."""

    def __init__(self, words: int, radius: int):
        self.radius = radius
        self.planes = [np.zeros(words, np.uint64) for _ in range(max(1, radius.bit_length()))]
        self.over = np.zeros(words, np.uint64)

    def add(self, x: np.ndarray) -> None:
        for k, p in enumerate(self.planes):
            carry = p & x
            self.planes[k] = p ^ x
            x = carry
        self.over |= x

    def within(self) -> np.ndarray:
        """Lanes whose count is at most the radius."""
        above, equal = self.over.copy(), ~self.over
        for k in range(len(self.planes) - 1, -1, -1):
            p = self.planes[k]
            if self.radius >> k & 1:
                equal = equal & p
            else:
                above |= equal & p
                equal = equal & ~p
        return ~above

    def keep(self, at: np.ndarray) -> None:
        self.planes = [p[at] for p in self.planes]
        self.over = self.over[at]


def bit_planes(values: np.ndarray) -> np.ndarray:
    """planes[k] holds bit k of all values, 64 values a word, with two words of padding."""
    n = -(-len(values) // 64)
    bits = np.zeros((n * 64, 64), np.uint8)
    bits[: len(values)] = np.unpackbits(values.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    packed = np.ascontiguousarray(np.packbits(bits.T, axis=1, bitorder="little")).view(np.uint64)
    return np.concatenate([packed, np.zeros((64, 2), np.uint64)], axis=1)


def _lanes(mask: np.ndarray) -> np.ndarray:
    n = -(-len(mask) // 64) * 64
    full = np.zeros(n, np.bool_)
    full[: len(mask)] = mask
    return np.packbits(full, bitorder="little").view(np.uint64)


def _sliced(words: np.ndarray, valid: np.ndarray, differing, radius: int) -> np.ndarray:
    """Positions of lanes within the radius. ``differing(k, words)``: the differing bits of plane k in these words."""
    count = Counters(len(words), radius)
    for k in range(64):
        count.add(differing(k, words))
        if k % 8 == 7:
            alive = valid & count.within()
            at = np.flatnonzero(alive)
            if not len(at):
                return np.zeros(0, np.int64)
            if 4 * len(at) < 3 * len(words):
                words, valid = words[at], valid[at]
                count.keep(at)
    alive = valid & count.within()
    hit = np.flatnonzero(np.unpackbits(alive.view(np.uint8), bitorder="little"))
    return words[hit // 64] * 64 + hit % 64


class Forest:
    def __init__(self, n: int):
        self.label = np.arange(n)

    def settle(self) -> None:
        while True:
            after = self.label[self.label]
            if np.array_equal(after, self.label):
                return
            self.label = after

    def join(self, a: np.ndarray, b: np.ndarray) -> None:
        self.settle()
        x, y = self.label[a], self.label[b]
        apart = x != y
        for p, q in set(zip(x[apart].tolist(), y[apart].tolist(), strict=True)):
            while self.label[p] != p:
                p = self.label[p]
            while self.label[q] != q:
                q = self.label[q]
            self.label[max(p, q)] = min(p, q)


def link_runs(values: np.ndarray, group: np.ndarray, radius: int = RADIUS) -> np.ndarray:
    """For sorted runs of equal ``group``, the position that stands for each value's component inside its run."""
    n, forest = len(values), Forest(len(values))
    firsts = np.flatnonzero(np.diff(group, prepend=group[0] - 1)) if n else np.zeros(0, np.int64)
    sizes = np.diff(np.append(firsts, n))
    room = np.repeat(sizes - 1, sizes) - (np.arange(n) - np.repeat(firsts, sizes))  # members after this one
    room[np.repeat(sizes > LARGE, sizes)] = 0
    planes = bit_planes(values)
    for d in range(1, int(room.max(initial=0)) + 1):
        valid = _lanes(room >= d)
        words = np.flatnonzero(valid)
        q, r = divmod(d, 64)

        def differing(k, w, q=q, r=r):
            p = planes[k]
            if not r:
                return p[w] ^ p[w + q]
            return p[w] ^ ((p[w + q] >> np.uint64(r)) | (p[w + q + 1] << np.uint64(64 - r)))

        at = _sliced(words, valid[words], differing, radius)
        if len(at):
            forest.join(at, at + d)
    for first, size in zip(firsts[sizes > LARGE].tolist(), sizes[sizes > LARGE].tolist(), strict=True):
        _spread(values[first : first + size], first, forest, radius)
    forest.settle()
    return forest.label


def _spread(values: np.ndarray, base: int, forest: Forest, radius: int) -> None:
    """Components of one large run: from each member to all that no component has reached."""
    left = np.arange(len(values))
    planes, valid = bit_planes(values), _lanes(np.ones(len(values), np.bool_))
    front: list[int] = []
    gone = 0
    reached = np.zeros(len(values), np.bool_)
    cursor = 0
    while True:
        if not front:
            while cursor < len(values) and reached[cursor]:
                cursor += 1
            if cursor == len(values):
                return
            front, root = [cursor], cursor
            reached[cursor] = True
            k = int(np.searchsorted(left, cursor))
            valid[k // 64] &= ~(np.uint64(1) << np.uint64(k % 64))
            gone += 1
        own = int(values[front.pop()])
        words = np.flatnonzero(valid)
        if not len(words):
            return
        at = _sliced(words, valid[words], lambda k, w, own=own: planes[k][w] ^ (_ALL if own >> k & 1 else np.uint64(0)), radius)
        if len(at):
            near = left[at]
            reached[near] = True
            forest.label[base + near] = base + root
            front += near.tolist()
            np.bitwise_and.at(valid, at // 64, ~(np.uint64(1) << (at % 64).astype(np.uint64)))
            gone += len(at)
        if gone * 2 > len(left) and len(left) > 64:
            left = left[~reached[left]]
            planes, valid, gone = bit_planes(values[left]) if len(left) else planes, _lanes(np.ones(len(left), np.bool_)), 0
            if not len(left):
                return


def block_masks(rows: int, radius: int = RADIUS) -> list[int]:
    """Bit masks of the keys. More blocks: longer keys and fewer chance meetings, but more rows to shuffle."""

    def cost(blocks: int) -> float:
        keys = comb(blocks, radius)
        return rows * keys * 300 + rows * rows / 2 / 2 ** (64 * (blocks - radius) / blocks) * keys * 3

    blocks = min(range(radius + 1, radius + 6), key=cost)
    edges = [round(64 * i / blocks) for i in range(blocks + 1)]
    parts = [((1 << b) - (1 << a)) for a, b in zip(edges, edges[1:], strict=False)]
    return [sum(c) for c in combinations(parts, blocks - radius)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def links(distinct: DataFrame, rows: int, radius: int = RADIUS, gather: int = 1 << 19) -> DataFrame:
    """Star edges (u, v) between distinct fingerprints, enough to connect all that are within the radius."""
    masks = block_masks(rows, radius)

    def run(batches):
        held: list[pa.RecordBatch] = []
        count = 0

        def flush(last: bool):
            nonlocal held, count
            if not count:
                return
            t, k, fp = (np.concatenate([b.column(i).to_numpy(zero_copy_only=False) for b in held]) for i in range(3))
            change = np.flatnonzero((np.diff(t) != 0) | (np.diff(k) != 0)) + 1
            end = len(t) if last else int(change[-1]) if len(change) else 0
            group = np.zeros(len(t), np.int64)
            group[change] = 1
            group = np.cumsum(group)
            held, count = [batch_of({"t": ("int", t[end:]), "k": ("long", k[end:]), "fp": ("long", fp[end:])})], len(t) - end
            if end:
                label = link_runs(fp[:end].view(np.uint64), group[:end], radius)
                own = np.flatnonzero(label != np.arange(end))
                if len(own):
                    yield batch_of({"u": ("long", fp[own]), "v": ("long", fp[label[own]])})

        waits = gather
        for b in batches:
            held.append(b)
            count += b.num_rows
            if count >= waits:
                yield from flush(False)
                waits = max(gather, 2 * count)
        yield from flush(True)

    keys = F.array(*(F.struct(F.lit(t).alias("t"), F.col("fp").bitwiseAND(F.lit(_signed(m))).alias("k")) for t, m in enumerate(masks)))
    keyed = distinct.select("fp", F.explode(keys).alias("key")).select("key.t", "key.k", "fp")
    return keyed.repartition(shuffle_width(distinct.sparkSession), "t", "k").sortWithinPartitions("t", "k", "fp").mapInArrow(lean(run), "u long, v long")


def _grouped(docs: DataFrame, radius: int):
    """The documents' fingerprints, their number, and fp, n, component_id of each distinct fingerprint."""
    narrow = materialize(fingerprints(docs), "fingerprints")
    total = narrow.count()
    distinct = materialize(narrow.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("n")), "distinct-fingerprints")
    labels = component_labels(links(distinct, distinct.count(), radius))
    labelled = materialize(distinct.join(labels.withColumnRenamed("node", "fp"), "fp", "left").withColumn("label", F.coalesce("label", "fp")), "labelled-fingerprints")
    members = labelled.groupBy("label").agg(F.min("least").alias("component_id"), F.count(F.lit(1)).alias("members"))
    return narrow, total, join_groups(labelled.select("fp", "n", "label"), members, "label", labelled.count(), "members").select("fp", "n", "component_id")


def near_groups(docs: DataFrame, radius: int = RADIUS) -> DataFrame:
    """doc_id, fingerprint, component_id of every document."""
    narrow, total, groups = _grouped(docs, radius)
    joined = join_groups(narrow, materialize(groups, "near-groups"), "fp", total, "n")
    return joined.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def drop_near_copies(docs: DataFrame, radius: int = RADIUS) -> DataFrame:
    """The documents without near copies: of each component the smallest doc_id stays. All columns kept."""
    narrow, total, groups = _grouped(docs, radius)
    joined = join_groups(narrow, materialize(groups, "near-groups"), "fp", total, "n")
    lost = materialize(joined.where("doc_id <> component_id").select("doc_id", F.col("text_hash").alias("__text_hash")).distinct(), "lost")
    return without(docs, lost, narrow)


def probably_in(rows: DataFrame, column: str, hashes: DataFrame) -> DataFrame:
    """Rows with ``maybe``: false if ``column`` (a 64-bit hash) is surely not among the distinct ``hashes`` (column h).

    By a Bloom filter of at most ``FILTER_BYTES``; with more entries than it is made for, it says maybe more often.
    """
    spark = rows.sparkSession
    power, n = 16, hashes.count()
    while 1 << power < 10 * n and 1 << power < 8 * FILTER_BYTES:
        power += 1

    def places(h: np.ndarray) -> list[np.ndarray]:
        with np.errstate(over="ignore"):
            return [(mix64(h.view(np.uint64) + np.uint64(k)) >> np.uint64(64 - power)).astype(np.int64) for k in range(4)]

    def mark(batches):
        bits = np.zeros(1 << power, np.bool_)
        some = False
        for b in batches:
            some = True
            for at in places(b.column(0).to_numpy()):
                bits[at] = True
        if some:
            yield batch_of({"bits": ("binary", [np.packbits(bits).tobytes()])})

    filled = np.zeros((1 << power) // 8, np.uint8)
    for r in hashes.repartition(max(1, min(16, n // 1_000_000 + 1))).mapInArrow(lean(mark), "bits binary").toLocalIterator():  # 16 at most
        filled |= np.frombuffer(bytes(r.bits), np.uint8)
    shared = spark.sparkContext.broadcast(filled)

    def probe(batches):
        for b in batches:
            h = b.column(b.num_columns - 1).to_numpy(zero_copy_only=False)
            found = np.ones(len(h), np.bool_)
            for at in places(h):
                found &= (shared.value[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1).astype(np.bool_)
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(found)], names=[*b.schema.names[:-1], "maybe"])

    hashed = rows.withColumn("__probe", F.col(column))
    return hashed.mapInArrow(lean(probe), type(hashed.schema)(hashed.schema.fields[:-1]).add("maybe", "boolean"))


def without(docs: DataFrame, lost: DataFrame, narrow: DataFrame) -> DataFrame:
    """The documents without the ``lost`` (doc_id, __text_hash), and once each. ``narrow``: doc_id and text_hash of all.

    Only rows that a Bloom filter of the lost and the repeated ones names are shuffled.
    """
    name = docs.columns[[c.lower() for c in docs.columns].index("doc_id")]
    again = narrow.where("doc_id is not null").groupBy("doc_id", F.col("text_hash").alias("__text_hash")).count().where("count > 1").drop("count")
    named = lost.unionByName(again).distinct().select(F.xxhash64("doc_id", "__text_hash").alias("h"))
    hidden = {c: f"__d{i}" for i, c in enumerate(docs.columns)}  # columns may have any names
    rows = docs.select(*(F.col(c).alias(h) for c, h in hidden.items()), F.col(name).cast("long").alias("doc_id"), F.xxhash64(F.col("text").cast("string")).alias("__text_hash")).withColumn("__h", F.xxhash64("doc_id", "__text_hash"))
    probed = probably_in(rows, "__h", named).withColumn("maybe", F.col("maybe") & F.col("doc_id").isNotNull())
    stays = probed.where("maybe").dropDuplicates(["doc_id", "__text_hash"]).join(lost, ["doc_id", "__text_hash"], "left_anti")
    back = [F.col(h).alias(c) for c, h in hidden.items()]
    return probed.where("not maybe").select(*back).unionByName(stays.select(*back))


def shingle_sets(raw: np.ndarray, bounds: np.ndarray, width: int = WIDTH):
    """Yield each text's set of word shingles: 64-bit hashes, ascending. Fewer words: the whole sequence, and so for none."""
    starts, ends, before = word_spans(raw, bounds)
    words = word_hashes(raw, starts, ends)
    n = len(words) - width + 1
    with np.errstate(over="ignore"):
        runs = mix64(sum((words[k : k + n] * _TURN[k] for k in range(width)), np.uint64(0))) if n > 0 else words[:0]
        for a, b in zip(before.tolist(), before.tolist()[1:], strict=False):
            if b - a >= width:
                yield np.unique(runs[a : b - width + 1])
            else:
                yield mix64(np.array([sum(int(w) * int(t) for w, t in zip(words[a:b], _TURN, strict=False)) + (b - a + 1 << 32) & 0xFFFFFFFFFFFFFFFF], np.uint64))


def wide_fingerprint(shingles: np.ndarray) -> np.ndarray:
    """A SimHash of ``WORDS`` 64-bit words."""
    ones = np.zeros(64 * WORDS, np.int64)
    for i in range(0, len(shingles), 1 << 13):
        part = shingles[i : i + (1 << 13)]
        with np.errstate(over="ignore"):
            h = np.stack([mix64(part + np.uint64(k + 1) * _TURN[0]) for k in range(WORDS)], axis=1)
        ones += np.unpackbits(h.view(np.uint8).reshape(len(part), -1), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return np.packbits(2 * ones > len(shingles), bitorder="little").view("<i8")


def _least_overlap(n, similarity: float):
    return np.ceil(similarity * n - 1e-9)


def _sketches(docs: DataFrame, similarity: float, width: int, keys: int) -> DataFrame:
    """doc_id, text_hash, sid (the set of shingles), n (its size), f (its fingerprint), keys (its least hashes), need."""

    def run(batches):
        free_words()
        for whole in batches:
            for b in slices(whole, 1):
                raw, bounds = buffers(b.column(1))
                sid, size, f, least, need = [], [], [], [], []
                for own in shingle_sets(raw, bounds, width):
                    prefix = len(own) - int(_least_overlap(len(own), similarity)) + 1
                    sid.append(_signed(xxhash.xxh64_intdigest(own.tobytes(), SEED)))
                    size.append(len(own))
                    f.append(wide_fingerprint(own))
                    least.append(own[: min(prefix, keys)].view("<i8"))
                    need.append(min(prefix, keys // 2))

                def lists(rows):
                    return pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, rows)]), pa.int32()), pa.array(np.concatenate(rows) if rows else np.zeros(0, np.int64), pa.int64()))

                yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(sid, pa.int64()), pa.array(size, pa.int64()), lists(f), lists(least), pa.array(need, pa.int32())], names=["doc_id", "text_hash", "sid", "n", "f", "keys", "need"])

    text = F.col("text").cast("string")
    return docs.select(F.col("doc_id").cast("long"), text, F.xxhash64(text).alias("h")).mapInArrow(lean(run), "doc_id long, text_hash long, sid long, n long, f array<long>, keys array<long>, need int")


def _compared(planes: np.ndarray, word: np.ndarray, shift: np.ndarray, valid: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(entry, lane, distance) of lanes within the radius: word ``word`` of all planes against the same, ``shift`` rows on.

    Distances are counted by carry-save counters, 64 comparisons a word; words whose lanes all exceed the radius go.
    """
    count = Counters(len(word), radius)
    entry = np.arange(len(word))
    q, r = word + shift // 64, (shift % 64).astype(np.uint64)
    turn = r > 0
    left = np.where(turn, 64 - r, 0).astype(np.uint64)
    for k in range(len(planes)):
        p = planes[k]
        count.add(p[word] ^ (p[q] >> r | np.where(turn, p[q + 1] << left, np.uint64(0))))
        if k % 16 == 15 and k >= radius:
            alive = valid & count.within()
            at = np.flatnonzero(alive)
            if not len(at):
                return (np.zeros(0, np.int64),) * 3
            if 4 * len(at) < 3 * len(word):
                word, q, r, turn, left, valid, entry = (x[at] for x in (word, q, r, turn, left, valid, entry))
                count.keep(at)
    alive = valid & count.within()
    at = np.flatnonzero(np.unpackbits(alive.view(np.uint8), bitorder="little"))
    distance = sum((p[at // 64] >> (at % 64).astype(np.uint64) & np.uint64(1)).astype(np.int64) << k for k, p in enumerate(count.planes))
    return entry[at // 64], at % 64, distance


def first_common(keys: np.ndarray, has: np.ndarray, a: np.ndarray, b: np.ndarray, piece: int = 1 << 14) -> np.ndarray:
    """For pairs of rows that share a key, the first one that they share. ``keys``: a row's keys in one order of all keys, ``has`` of them."""
    out = np.empty(len(a), np.int64)
    width = np.arange(keys.shape[1])
    for i in range(0, len(a), piece):
        x, y = a[i : i + piece], b[i : i + piece]
        same = (keys[x][:, :, None] == keys[y][:, None, :]) & (width < has[x][:, None])[:, :, None] & (width < has[y][:, None])[:, None, :]
        out[i : i + piece] = keys[x, same.any(2).argmax(1)]
    return out


def marked(run: np.ndarray, key: np.ndarray, n: np.ndarray, label: np.ndarray, apart: np.ndarray, keys: np.ndarray, has: np.ndarray, f: np.ndarray, similarity: float, radius: int, lanes: int = 1 << 12) -> np.ndarray:
    """Which rows of sorted runs may be similar to another row of their run.

    Two rows are compared if their sizes allow it, their labels differ, they are not both ``apart``, this is the first key
    that they share, and one of them is not marked yet; by their fingerprints (``f``: a row of words each), or not at all
    if they are tiny.
    """
    rows = len(n)
    firsts = np.flatnonzero(np.diff(run, prepend=run[0] - 1)) if rows else np.zeros(0, np.int64)
    inner = np.arange(rows) - np.repeat(firsts, np.diff(np.append(firsts, rows)))
    planes, least, out = None, _least_overlap(n, similarity), np.zeros(rows, np.bool_)
    waits: list[list[np.ndarray]] = [[], [], []]  # word, shift, valid lanes

    def near(u: np.ndarray, v: np.ndarray) -> None:
        new = ~(out[u] & out[v])
        u, v = u[new], v[new]
        here = first_common(keys, has, u, v) == key[u] if len(u) else new[:0]
        out[u[here]] = out[v[here]] = True

    def compare() -> None:
        nonlocal planes
        if not waits[0]:
            return
        if planes is None:
            planes = np.concatenate([bit_planes(np.ascontiguousarray(f[:, k])) for k in range(f.shape[1])])
        word, shift, valid = (np.concatenate(x) for x in waits)
        for x in waits:
            x.clear()
        at, lane, _ = _compared(planes, word, shift, valid, radius)
        u = word[at] * 64 + lane
        near(u, u + shift[at])

    open_, d = np.flatnonzero(inner > 0), 0
    while len(open_):
        d += 1
        open_ = open_[inner[open_] >= d]
        open_ = open_[n[open_ - d] >= least[open_]]  # sizes ascend: what is too small once stays so
        before = open_ - d
        maybe = open_[(label[open_] != label[before]) & ~(apart[open_] & apart[before]) & ~(out[open_] & out[before])]
        tiny = n[maybe - d] < TINY
        near(maybe[tiny] - d, maybe[tiny])
        far = maybe[~tiny] - d
        if len(far):
            word, at = np.unique(far // 64, return_inverse=True)
            valid = np.zeros(len(word), np.uint64)
            np.bitwise_or.at(valid, at, np.uint64(1) << (far % 64).astype(np.uint64))
            for x, y in zip(waits, (word, np.full(len(word), d), valid), strict=True):
                x.append(y)
            if sum(map(len, waits[0])) >= lanes:
                compare()
    compare()
    return out


def joined(sets: list[np.ndarray], label: np.ndarray, apart: np.ndarray, similarity: float) -> np.ndarray:
    """For sets in ascending order of size, the position that stands for each one's component: exact Jaccard similarity.

    A set is held against all that are large enough at once: its shingles are marked in the run's vocabulary, and the marks
    that each other set meets are counted.
    """
    m, n = len(sets), np.array([len(x) for x in sets])
    _, code = np.unique(np.concatenate(sets), return_inverse=True)
    ends = np.cumsum(n)
    starts, least, forest = ends - n, _least_overlap(n, similarity), Forest(m)
    _, same = np.unique(label, return_index=True, return_inverse=True)[1:]
    one = np.unique(label, return_index=True)[1][same]
    forest.join(np.arange(m), one)
    own = np.zeros(int(code.max()) + 1, np.bool_)
    for v in range(1, m):
        low = int(np.searchsorted(n[:v], least[v]))
        if low == v:
            continue
        forest.settle()
        other = np.flatnonzero((forest.label[low:v] != forest.label[v]) & ~(apart[low:v] & apart[v])) + low
        if not len(other):
            continue
        own[code[starts[v] : ends[v]]] = True
        if 4 * len(other) > v - low:
            both = np.add.reduceat(own[code[starts[low] : ends[v - 1]]].astype(np.int64), starts[low:v] - starts[low])[other - low]
        else:
            both = np.array([np.count_nonzero(own[code[starts[u] : ends[u]]]) for u in other.tolist()])
        own[code[starts[v] : ends[v]]] = False
        links = other[both >= similarity * (n[other] + n[v] - both) - 1e-9]
        if len(links):
            forest.join(links, np.full(len(links), v))
    forest.settle()
    return forest.label


def _marks(rows: DataFrame, similarity: float, radius: int, gather: int = 1 << 16) -> DataFrame:
    """(key, block, sid) of rows that may be similar to another row of their block, by bit-sliced comparison."""

    def run(batches):
        held: list[pa.RecordBatch] = []
        count, waits = 0, gather

        def flush(last: bool):
            nonlocal held, count
            if not count:
                return
            t = pa.Table.from_batches(held).combine_chunks()
            key, block, n, sid, label, apart = (t.column(i).to_numpy() for i in range(6))
            change = np.flatnonzero((np.diff(key) != 0) | (np.diff(block) != 0)) + 1
            end = len(key) if last else int(change[-1]) if len(change) else 0
            group = np.zeros(len(key), np.int64)
            group[change] = 1
            held, count = t.slice(end).combine_chunks().to_batches(), len(key) - end
            if end:
                own = t.slice(0, end).combine_chunks()
                f = own.column(7).chunk(0).flatten().to_numpy().view(np.uint64).reshape(end, WORDS)
                lists = own.column(6).chunk(0)
                has = np.diff(lists.offsets.to_numpy())
                keys = np.zeros((end, max(1, int(has.max()))), np.int64)
                keys[np.arange(keys.shape[1]) < has[:, None]] = lists.flatten().to_numpy()
                at = np.flatnonzero(marked(np.cumsum(group[:end]), key[:end], n[:end], label[:end], apart[:end], keys, has, f, similarity, radius))
                if len(at):
                    yield batch_of({"key": ("long", key[at]), "block": ("long", block[at]), "sid": ("long", sid[at])})

        for b in batches:
            held.append(b)
            count += b.num_rows
            if count >= waits:
                yield from flush(False)
                waits = max(gather, 2 * count)
        yield from flush(True)

    columns = ("key", "block", "n", "sid", "label", "apart", "keys", "f")
    dealt = rows.select(*columns).repartition(shuffle_width(rows.sparkSession), "key", "block").sortWithinPartitions("key", "block", "n", "sid")
    return dealt.mapInArrow(lean(run), "key long, block long, sid long")


def _links(rows: DataFrame, similarity: float, width: int) -> DataFrame:
    """Star edges (u, v) of the components that similar sets make in each block; rows have key, block, n, sid, label, apart, text."""

    def run(batches):
        now, held = None, []

        def done():
            if len(held) > 1:
                sid, label, apart, sets = zip(*held, strict=True)
                ends = joined(list(sets), np.array(label, np.int64), np.array(apart), similarity)
                yield from ((sid[i], sid[j]) for i, j in enumerate(ends.tolist()) if i != j)

        def out(pairs):
            pairs = list(pairs)
            if pairs:
                u, v = zip(*pairs, strict=True)
                yield batch_of({"u": ("long", u), "v": ("long", v)})

        for whole in batches:
            for b in slices(whole, 5):
                found = []
                for key, block, sid, label, apart, own in zip(*(b.column(i).to_pylist() for i in range(5)), shingle_sets(*buffers(b.column(5)), width), strict=True):
                    if (key, block) != now:
                        found += done()
                        now, held = (key, block), []
                    held.append((sid, label, apart, own))
                yield from out(found)
        yield from out(done())

    dealt = rows.select("key", "block", "sid", "label", "apart", "text", "n").repartition(shuffle_width(rows.sparkSession), "key", "block").sortWithinPartitions("key", "block", "n", "sid")
    return dealt.mapInArrow(lean(run), "u long, v long")


def similar_groups(docs: DataFrame, similarity: float = SIMILARITY, width: int = WIDTH, keys: int = KEYS, hot: int = HOT, block: int = BLOCK) -> tuple[DataFrame, DataFrame]:
    """(doc_id, text_hash, sid) of every document, and (sid, component_id): sets of shingles linked by Jaccard similarity.

    Candidates share one of the ``keys`` least hashes of their shingles (all of the prefix that an exact prefix filter
    takes, where that is shorter): two similar sets lack such a hash with a chance below (1 - similarity) ** (keys / 2),
    4e-9 a pair. Keys of more than ``hot`` sets (passages that many texts share) are used only by sets that have fewer
    than half of their keys left without them. A key's sets are compared in blocks of at most about ``block`` rows by
    bit-sliced wide fingerprints, the radius six deviations beyond the distance at ``similarity``, and only under the first
    key that two sets share. The texts of those that may have a partner then go to their block, where their sets of
    shingles decide, exactly; what has joined there is not compared again, and only a star of each component leaves it.
    A key of several blocks is compared inside them first, and then between its largest component and all others.
    """
    spark = docs.sparkSession
    ship_package(spark)
    bits = 64 * WORDS
    p = float(np.arccos(2 * similarity / (1 + similarity)) / np.pi)
    radius = int(np.ceil(bits * p + 6 * np.sqrt(bits * p * (1 - p))))
    narrow = materialize(_sketches(docs, similarity, width, keys), "sketches")
    sets = narrow.groupBy("sid").agg(F.min("doc_id").alias("least"), F.min("text_hash").alias("text_hash"), F.first("n").alias("n"), F.first("f").alias("f"), F.first("keys").alias("keys"), F.first("need").alias("need"))
    sets = materialize(sets, "sets")
    each = sets.select("sid", F.explode("keys").alias("key"))
    shared = materialize(each.groupBy("key").agg(F.count(F.lit(1)).alias("size")).where("size > 1"), "shared-keys")
    met = materialize(each.join(shared, "key"), "met-keys")
    several = met.groupBy("sid").agg(F.sort_array(F.collect_list(F.struct((F.col("size") > hot).alias("hot"), "key"))).alias("met"))  # at most ``keys``
    lacks = F.size(F.filter("met", lambda m: m["hot"]))
    described = sets.join(several, "sid").select("sid", "n", "f", "text_hash", F.transform("met", lambda m: m["key"]).alias("keys"), (F.size("keys") - lacks < F.col("need")).alias("bound"))
    described = materialize(described, "described-sets")
    text = docs.select(F.col("text").cast("string").alias("text")).withColumn("text_hash", F.xxhash64("text"))
    blocks = F.ceil(F.col("size") / block).cast("long")
    home = F.pmod(F.xxhash64("sid"), blocks)

    def found(placed: DataFrame) -> DataFrame:
        """Links between the placed rows (key, size, sid, label, block)."""
        placed = placed.join(described, "sid").withColumn("apart", (F.col("size") > hot) & ~F.col("bound"))
        some = materialize(_marks(placed, similarity, radius), "marked")
        wanted = materialize(some.select("sid").distinct().join(described.select("sid", "text_hash"), "sid"), "wanted")
        texts = probably_in(text, "text_hash", wanted.select(F.col("text_hash").alias("h")).distinct()).where("maybe").join(wanted, "text_hash").dropDuplicates(["sid"]).select("sid", "text")
        rows = some.join(placed.select("key", "block", "sid", "n", "label", "apart"), ["key", "block", "sid"]).join(texts, "sid")
        return materialize(_links(rows, similarity, width), "links")

    labels = component_labels(found(met.withColumn("label", F.col("sid")).withColumn("block", home)))
    if shared.where(F.col("size") > block).limit(1).count():
        # to every block of a key go the sets outside its largest component, or those that are bound, if fewer
        labels = materialize(labels, "set-labels")
        wide = met.where(F.col("size") > block).join(labels.withColumnRenamed("node", "sid"), "sid", "left").withColumn("label", F.coalesce("label", "sid")).join(described.select("sid", "bound"), "sid")
        by_label = wide.groupBy("key", "label").agg(F.count(F.lit(1)).alias("m"), F.sum(F.col("bound").cast("long")).alias("b"))
        largest = by_label.groupBy("key").agg(F.max_by("label", F.struct("m", "label")).alias("main"), F.max("m").alias("m"), F.sum("m").alias("every"), F.sum("b").alias("b")).where("m < every and b > 0")
        wide = wide.join(largest, "key").withColumn("goes", F.when(F.col("b") < F.col("every") - F.col("m"), F.col("bound")).otherwise(F.col("label") != F.col("main")))
        spread = F.when(F.col("goes"), F.sequence(F.lit(0).cast("long"), blocks - 1)).otherwise(F.array(home))
        more = found(wide.withColumn("block", F.explode(spread)).select("key", "size", "sid", "label", "block"))
        labels = component_labels(more.unionByName(labels.select(F.col("node").alias("u"), F.col("label").alias("v"))))
    labelled = sets.join(labels.withColumnRenamed("node", "sid"), "sid", "left").select("sid", "least", F.coalesce("label", "sid").alias("label"))
    groups = labelled.groupBy("label").agg(F.min("least").alias("component_id"))
    return narrow.select("doc_id", "text_hash", "sid"), labelled.join(groups, "label").select("sid", "component_id")


def drop_similar(docs: DataFrame, similarity: float = SIMILARITY, width: int = WIDTH) -> DataFrame:
    """The documents without near copies (Jaccard similarity of word shingles): of each component the smallest doc_id stays.

    All columns kept. Rows without doc_id stay; of rows that repeat in doc_id and text one stays. Only rows that a Bloom
    filter of the lost ones names are shuffled.
    """
    narrow, groups = similar_groups(docs, similarity, width)
    own = materialize(groups, "similar-groups")
    lost = materialize(narrow.join(own, "sid").where("doc_id <> component_id").select("doc_id", F.col("text_hash").alias("__text_hash")).distinct(), "lost")
    return without(docs, lost, narrow)
