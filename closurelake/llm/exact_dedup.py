"""Exact dedup by two-pass Bloom filtering: only rows whose hash may repeat are shuffled.

Pass 1 builds a filter of hashes seen at least twice: ``HASHES`` sub-filters of 2-bit saturating counters, of which
the bits "two or more" are kept. A repeated hash sets all its bits, so none is missed; a hash seen once passes as
repeated only by collision. Pass 2 probes it: rows not in the filter are unique and go straight through, the others
are grouped by SHA-256 of the normalised text. The filter is broadcast; its size is bounded by ``max_filter_bytes``
whatever the corpus, and beyond that more rows are shuffled (narrow digests of 50 bytes), never fewer.

Defined cases: null text is the empty text; null doc_id is below every other; equal texts with equal doc_id are the
same document and carry the same decision (``drop_copies`` returns one of them); an empty table gives no rows; other
columns, whatever their names, are carried by ``drop_copies`` and ignored by ``copy_groups``.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closurelake.llm.common import LOWER, as_bytes, batch_of, free_words, lean
from closurelake.operators.skew import join_groups
from closurelake.runtime import materialize, ship_package

HASHES = 4
BITS_PER_ROW = 16
SEGMENT = 16  # a segment has 2 ** SEGMENT positions
_FACTORS = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93], np.uint64)


def _digest(text: bytes) -> tuple[bytes, int]:
    text = text.translate(LOWER)
    return hashlib.sha256(text).digest(), xxhash.xxh3_64_intdigest(text)


def digests(docs: DataFrame) -> DataFrame:
    """doc_id, sha, h of every document: the narrow table that both passes read."""

    def run(batches):
        free_words()
        for b in batches:
            both = [_digest(x) for x in as_bytes(b.column(1))]
            yield batch_of({"doc_id": ("long", b.column(0)), "sha": ("binary", [x[0] for x in both]), "h": ("long", np.array([x[1] for x in both], np.uint64).view(np.int64))})

    ship_package(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string").alias("text")).mapInArrow(lean(run), "doc_id long, sha binary, h long")


def _places(h: np.ndarray, power: int) -> list[np.ndarray]:
    with np.errstate(over="ignore"):
        return [(h * f) >> np.uint64(64 - power) for f in _FACTORS]


def repeat_filter(hashes: DataFrame, rows: int, max_filter_bytes: int = 64 << 20) -> list[np.ndarray]:
    """Pass 1: for each hash function, the bits of positions that two or more rows set."""
    power = SEGMENT
    while (1 << power) * HASHES < rows * BITS_PER_ROW and (1 << (power + 1)) * HASHES // 8 <= max_filter_bytes:
        power += 1

    def local(batches):
        parts = [b.column(0).to_numpy(zero_copy_only=False).view(np.uint64) for b in batches]
        if not parts:
            return
        h, n = np.unique(np.concatenate(parts), return_counts=True)
        h = np.concatenate([h, h[n > 1]])  # a hash counts at most twice, so a huge group is two entries
        for j, place in enumerate(_places(h, power)):
            place.sort()
            segment = (place >> np.uint64(SEGMENT)).astype(np.int64)
            cut = np.flatnonzero(np.diff(segment, prepend=-1)) if len(segment) else []
            inner = (place & np.uint64((1 << SEGMENT) - 1)).astype(np.uint16)
            ids = [j << 40 | int(segment[c]) for c in cut]
            yield batch_of({"segment": ("long", ids), "places": ("binary", [x.tobytes() for x in np.split(inner, cut[1:])] if len(cut) else [])})

    def merge(table: pa.Table) -> pa.Table:
        seen = np.zeros(1 << SEGMENT, np.int32)
        for x in table.column("places").to_pylist():
            seen += np.bincount(np.frombuffer(x, np.uint16), minlength=1 << SEGMENT).astype(np.int32)
        return pa.Table.from_batches([batch_of({"segment": ("long", [table.column("segment")[0].as_py()]), "bits": ("binary", [np.packbits(seen > 1).tobytes()])})])

    built = hashes.select("h").mapInArrow(lean(local), "segment long, places binary").groupBy("segment").applyInArrow(merge, "segment long, bits binary")
    filters = [np.zeros((1 << power) // 8, np.uint8) for _ in range(HASHES)]
    width = (1 << SEGMENT) // 8
    for r in built.toLocalIterator():  # at most max_filter_bytes in all
        j, s = r.segment >> 40, r.segment & ((1 << 40) - 1)
        filters[j][s * width : (s + 1) * width] = np.frombuffer(bytes(r.bits), np.uint8)
    return filters


def _probe(filters: list[np.ndarray], h: np.ndarray) -> np.ndarray:
    power = int(len(filters[0]) * 8).bit_length() - 1
    found = np.ones(len(h), np.bool_)
    for bits, place in zip(filters, _places(h, power), strict=True):
        found &= (bits[(place >> np.uint64(3)).astype(np.int64)] >> (7 - (place & np.uint64(7)).astype(np.uint8))) & 1 == 1
    return found


def _two_passes(docs: DataFrame, max_filter_bytes: int):
    spark = docs.sparkSession
    narrow = materialize(digests(docs), "digests")
    rows = narrow.count()
    filters = spark.sparkContext.broadcast(repeat_filter(narrow, rows, max_filter_bytes))

    def probe(batches):
        for b in batches:
            h = b.column(2).to_numpy(zero_copy_only=False).view(np.uint64)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(_probe(filters.value, h))], names=["doc_id", "sha", "maybe"])

    probed = narrow.mapInArrow(probe, "doc_id long, sha binary, maybe boolean")
    groups = materialize(probed.where("maybe").groupBy("sha").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size")).where("group_size > 1"), "copy-groups")
    return rows, filters, probed, groups


def copy_groups(docs: DataFrame, max_filter_bytes: int = 64 << 20) -> DataFrame:
    """One row a document: doc_id, keep_id, group_size, kept, text_sha256."""
    rows, _, probed, groups = _two_passes(docs, max_filter_bytes)
    single = probed.where("not maybe").select("doc_id", "sha", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"))
    joined = join_groups(probed.where("maybe").select("doc_id", "sha"), groups, "sha", rows, "group_size")
    several = joined.select("doc_id", "sha", F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id")).alias("keep_id"), F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"))
    return single.unionByName(several).select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), F.lower(F.hex("sha")).alias("text_sha256"))


def drop_copies(docs: DataFrame, max_filter_bytes: int = 64 << 20) -> DataFrame:
    """The documents without exact copies, all columns kept; only possibly repeated rows are shuffled."""
    rows, filters, probed, groups = _two_passes(docs, max_filter_bytes)
    schema = docs.schema
    at, tx = (([c.lower() for c in docs.columns]).index(c) for c in ("doc_id", "text"))

    def flag(batches):
        free_words()
        for b in batches:
            both = [_digest(x) for x in as_bytes(pc.cast(b.column(tx), pa.string()))]
            h = np.array([x[1] for x in both], np.uint64)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([x[0] for x in both], pa.binary()), pa.array(_probe(filters.value, h))], names=[*b.schema.names, "__sha", "__maybe"])

    flagged = docs.mapInArrow(lean(flag), type(schema)(schema.fields[:]).add("__sha", "binary").add("__maybe", "boolean"))
    lost = join_groups(probed.where("maybe").select("doc_id", "sha"), groups, "sha", rows, "group_size", outer=False).where(~F.col("doc_id").eqNullSafe(F.col("keep_id"))).select(F.col("doc_id").alias("__id"), F.col("sha").alias("__lost"))
    name = docs.columns[at]
    once = flagged.where("__maybe").dropDuplicates([name, "__sha"])
    stays = once.join(lost, F.col(name).eqNullSafe(F.col("__id")) & (F.col("__sha") == F.col("__lost")), "left_anti")
    return flagged.where("not __maybe").drop("__sha", "__maybe").unionByName(stays.drop("__sha", "__maybe"))
