"""Token-ID files: fixed-size blocks of ids, transposed into bit (or byte) planes, each plane compressed by zstandard.

A file holds the documents of one range of doc_id in ascending order. Layout: the planes of all blocks; a table with
the doc_ids and their lengths; a chunk index with every block's place, number of ids and plane sizes; a fixed footer.
Planes that are zero throughout take no bytes. A file is named in the manifest only after its task has ended well, so
files of lost or repeated attempts are never read.

Defined cases: null text is the empty text (the end id alone); null doc_id comes before all others; documents of equal
doc_id are ordered by the checksum of their ids; an empty table gives no file; other columns are ignored.
"""

from __future__ import annotations

import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.fs
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closurelake.llm.common import batch_of, lean
from closurelake.llm.tokens import LARGE, default_path, encoded, encoder
from closurelake.runtime import materialize, scratch, ship_package, shuffle_width

BLOCK = 1 << 16
LEVEL = 1
_MAGIC = b"CLTOKPL1"
_FOOTER = struct.Struct("<QQQQBBI8s")  # doc table at, chunk index at, documents, ids, bits, planes are bytes, block, magic


def split_planes(ids: np.ndarray, bits: int, by_byte: bool) -> list[bytes]:
    """The planes of a block, lowest first; an all-zero plane is empty."""
    size = bits // 8
    raw = ids.astype(f"<u{size}").view(np.uint8).reshape(len(ids), size)
    if by_byte:
        planes = [np.ascontiguousarray(raw[:, k]) for k in range(size)]
    else:
        planes = [np.packbits((raw[:, k] >> j) & 1) for k in range(size) for j in range(8)]
    return [p.tobytes() if p.any() else b"" for p in planes]


def join_planes(planes: list[bytes], n: int, bits: int, by_byte: bool) -> np.ndarray:
    size = bits // 8
    raw = np.zeros((n, size), np.uint8)
    for k, plane in enumerate(planes):
        if not plane:
            continue
        got = np.frombuffer(plane, np.uint8)
        if by_byte:
            raw[:, k] = got
        else:
            raw[:, k // 8] |= np.unpackbits(got, count=n) << (k % 8)
    return raw.view(f"<u{size}").reshape(n)


class TokenFileWriter:
    def __init__(self, sink, bits: int = 16, by_byte: bool = False, block: int = BLOCK, level: int = LEVEL):
        self.sink, self.bits, self.by_byte, self.block = sink, bits, by_byte, block
        self.zip = zstandard.ZstdCompressor(level=level)
        self.waiting: list[np.ndarray] = []
        self.waits = self.at = self.ids = 0
        self.index: list[tuple[int, int, list[int]]] = []
        self.docs: list[tuple[int | None, int]] = []

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        self.docs.append((doc_id, len(ids)))
        self.ids += len(ids)
        self.waiting.append(ids)
        self.waits += len(ids)
        if self.waits >= self.block:
            all_ids = np.concatenate(self.waiting)
            full = len(all_ids) // self.block * self.block
            for i in range(0, full, self.block):
                self._block(all_ids[i : i + self.block])
            self.waiting, self.waits = [all_ids[full:]], len(all_ids) - full

    def _block(self, ids: np.ndarray) -> None:
        planes = [self.zip.compress(p) if p else b"" for p in split_planes(ids, self.bits, self.by_byte)]
        self.index.append((self.at, len(ids), [len(p) for p in planes]))
        self._put(b"".join(planes))

    def _put(self, data: bytes) -> None:
        self.sink.write(data)
        self.at += len(data)

    def close(self) -> None:
        if self.waits:
            self._block(np.concatenate(self.waiting))
        docs_at = self.at
        names = np.array([-1 if d is None else d for d, _ in self.docs], "<i8")
        lengths = np.array([n for _, n in self.docs], "<i8")
        null = np.packbits([d is None for d, _ in self.docs]).tobytes() if self.docs else b""
        self._put(self.zip.compress(names.tobytes() + lengths.tobytes() + null))
        index_at = self.at
        flat = [[a, n, *sizes] for a, n, sizes in self.index]
        self._put(self.zip.compress(np.array(flat, "<i8").tobytes()))
        self._put(_FOOTER.pack(docs_at, index_at, len(self.docs), self.ids, self.bits, self.by_byte, self.block, _MAGIC))


class TokenFile:
    """Random access: ``ids(start, n)`` reads only the blocks that it needs."""

    def __init__(self, source):
        self.source, self.zip = source, zstandard.ZstdDecompressor()
        size = source.size()
        docs_at, index_at, self.documents, self.total, self.bits, self.by_byte, self.block, magic = _FOOTER.unpack(source.read_at(_FOOTER.size, size - _FOOTER.size))
        if magic != _MAGIC:
            raise ValueError("not a token file")
        table = self.zip.decompress(source.read_at(index_at - docs_at, docs_at), max_output_size=1 << 31)
        self.doc_ids = np.frombuffer(table, "<i8", self.documents)
        self.lengths = np.frombuffer(table, "<i8", self.documents, 8 * self.documents)
        self.null = np.unpackbits(np.frombuffer(table, np.uint8, offset=16 * self.documents), count=self.documents).astype(bool)
        planes = self.bits // 8 if self.by_byte else self.bits
        raw = self.zip.decompress(source.read_at(size - _FOOTER.size - index_at, index_at), max_output_size=1 << 31)
        self.index = np.frombuffer(raw, "<i8").reshape(-1, 2 + planes)

    def chunk(self, k: int) -> np.ndarray:
        at, n, *sizes = self.index[k].tolist()
        raw, cut, planes = self.source.read_at(sum(sizes), at), 0, []
        for s in sizes:
            planes.append(self.zip.decompress(raw[cut : cut + s]) if s else b"")
            cut += s
        return join_planes(planes, n, self.bits, self.by_byte)

    def ids(self, start: int, n: int) -> np.ndarray:
        if n <= 0:
            return np.zeros(0, f"<u{self.bits // 8}")
        first, last = start // self.block, (start + n - 1) // self.block
        got = np.concatenate([self.chunk(k) for k in range(first, last + 1)])
        return got[start - first * self.block :][:n]


def write_token_files(docs: DataFrame, base: str, tokenizer: str | None = None, end_id: int = 1, planes: str = "bit", block: int = BLOCK) -> DataFrame:
    """Encode all documents into token files under the URI ``base``; the manifest: part, file, documents, ids.

    Ids are made where the text is read and only they are shuffled, to one file for each range of doc_id.
    """
    spark, path = docs.sparkSession, tokenizer or default_path()
    ship_package(spark)
    parts = shuffle_width(spark)
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    steps = [i / parts for i in range(1, parts)]
    borders = keyed.agg(F.percentile_approx("doc_id", F.array(*map(F.lit, steps)), 20 * parts) if steps else F.lit(None)).first()[0] or []
    borders = np.array(sorted(set(borders)), np.int64)

    def encode(batches):
        enc = encoder(path, **LARGE)
        width = enc.dtype.itemsize
        for whole in batches:
            for b, ids, cut in encoded(enc, whole, 1, end_id):
                names = b.column(0)
                part = np.searchsorted(borders, names.fill_null(np.iinfo(np.int64).min).to_numpy(zero_copy_only=False), "left").astype(np.int32)
                wide = memoryview(ids.astype("<u4")).cast("B")
                crc = [zlib.crc32(wide[4 * a : 4 * z]) for a, z in zip(cut.tolist(), cut.tolist()[1:], strict=False)]
                data = pa.Array.from_buffers(pa.large_binary(), b.num_rows, [None, pa.py_buffer(cut * width), pa.py_buffer(ids)]).cast(pa.binary())
                yield batch_of({"part": ("int", part), "doc_id": ("long", names), "crc": ("long", crc), "ids": ("binary", data)})

    def write(batches):
        enc = encoder(path, **LARGE)
        files, out = pa.fs.FileSystem.from_uri(base), {}
        files[0].create_dir(files[1], recursive=True)
        for b in batches:
            for part, doc_id, ids in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(3), strict=True):
                if part not in out:
                    name = f"part-{part:06d}-{uuid.uuid4().hex}.ctok"
                    sink = files[0].open_output_stream(f"{files[1]}/{name}")
                    out[part] = name, sink, TokenFileWriter(sink, enc.dtype.itemsize * 8, planes == "byte", block)
                out[part][2].add(doc_id, np.frombuffer(ids.as_buffer(), enc.dtype))
        for part, (name, sink, writer) in out.items():
            writer.close()
            sink.close()
            yield batch_of({"part": ("int", [part]), "file": ("string", [name]), "documents": ("long", [len(writer.docs)]), "ids": ("long", [writer.ids])})

    made = keyed.mapInArrow(lean(encode), "part int, doc_id long, crc long, ids binary")
    dealt = made.repartitionById(parts, F.col("part")).sortWithinPartitions("part", "doc_id", "crc")
    return materialize(dealt.mapInArrow(lean(write), "part int, file string, documents long, ids long"), "token-manifest")


def read_token_files(manifest: DataFrame, base: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the files; one task a file."""
    spark = manifest.sparkSession
    rows, before = [], 0
    for r in manifest.orderBy("part").collect():  # a row a file, as many as there are partitions
        rows.append((r.file, before))
        before += r.ids

    def read(batches):
        store, root = pa.fs.FileSystem.from_uri(base)
        for b in batches:
            for name, at in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                with store.open_input_file(f"{root}/{name}") as source:
                    f = TokenFile(source)
                    ends = np.cumsum(f.lengths)
                    starts = ends - f.lengths
                    crc, doc, done = [], 0, 0
                    now = 0
                    for k in range(len(f.index)):
                        ids = f.chunk(k).astype("<u4")
                        low, high = done, done + len(ids)
                        while doc < f.documents and ends[doc] <= high:
                            crc.append(zlib.crc32(ids[max(starts[doc], low) - low : ends[doc] - low], now))
                            doc, now = doc + 1, 0
                        if doc < f.documents and starts[doc] < high:
                            now = zlib.crc32(ids[max(starts[doc], low) - low :], now)
                        done = high
                    yield batch_of({"doc_id": ("long", pa.array(f.doc_ids, pa.int64(), mask=f.null)), "start": ("long", starts + at), "n_tokens": ("long", f.lengths), "ids_crc32": ("long", crc)})

    listed = spark.createDataFrame(rows, "file string, before long").repartition(max(1, len(rows)))
    return listed.mapInArrow(lean(read), "doc_id long, start long, n_tokens long, ids_crc32 long")


def round_trip(docs: DataFrame, tokenizer: str | None = None, planes: str = "bit") -> DataFrame:
    """Write all documents as token files in the shared folder and describe them from the files."""
    base = scratch(docs.sparkSession, "tokens")
    return read_token_files(write_token_files(docs, base, tokenizer, planes=planes), base)
