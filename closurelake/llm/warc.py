"""WARC archives with a two-level capture index.

Every page becomes a record, compressed as a gzip member of its own. Of pages with equal payloads the one with the
smallest page_id is a response and the others are revisit records that refer to it. The index sorts all captures by
reversed-host URL key into compressed blocks of ``BLOCK_LINES`` lines; a sparse directory has a row a block. A lookup
finds its blocks by binary search in the directory, its lines by binary search in a block, and reads only the ranges
of the records. Archives and blocks are named in written tables only after their tasks have ended well.

Defined cases: null html is the empty payload; a null url has the key "-" and no target field; a null page_id is
always a response; rows that repeat a response's page_id and payload are responses too; an empty table gives no rows;
other columns are ignored.
"""

from __future__ import annotations

import base64
import bisect
import hashlib
import json
import re
import uuid
import zlib
from dataclasses import dataclass
from urllib.parse import urlsplit

import pyarrow as pa
import pyarrow.fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closurelake.llm.common import as_bytes, batch_of
from closurelake.operators.skew import join_groups
from closurelake.runtime import materialize, scratch, ship_package, shuffle_width

BLOCK_LINES = 3000
LEVEL = 4
READ_AHEAD = 4 << 20
CAPTURED = "1970-01-01T00:00:00Z"  # the pages table has no capture time
_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n"


def url_key(url: str | None) -> str:
    """Host parts reversed and joined by commas, then the path and query: com,example)/a?b."""
    if not url:
        return "-"
    try:
        p = urlsplit(url.strip())
        host, port = (p.hostname or "").rstrip("."), p.port
    except ValueError:
        return re.sub(r"[\s\x00-\x20]", lambda m: f"%{ord(m[0]):02X}", url.lower())
    at = ",".join(reversed(host.split("."))) + (f":{port}" if port and port not in (80, 443) else "")
    return re.sub(r"[\s\x00-\x20]", lambda m: f"%{ord(m[0]):02X}", f"{at}){p.path.lower() or '/'}{'?' + p.query.lower() if p.query else ''}")


def _digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def _record_id(page_id, digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{page_id}/{digest}')}>"


def _field(value: str) -> str:
    return re.sub(r"[\s\x00-\x20\x7f]", lambda m: "".join(f"%{b:02X}" for b in m[0].encode()), value)


def record(page_id, url: str | None, payload: bytes, digest: str, first: int | None = None, first_url: str | None = None) -> bytes:
    """One WARC record, compressed; a revisit if ``first`` is given."""
    head = {"WARC-Type": "response" if first is None else "revisit", "WARC-Record-ID": _record_id(page_id, digest), "WARC-Date": CAPTURED}
    if url is not None:
        head["WARC-Target-URI"] = _field(url)
    head["WARC-Payload-Digest"] = f"sha1:{digest}"
    if page_id is not None:
        head["WARC-Page-ID"] = str(page_id)
    block = _HTTP % len(payload)
    if first is None:
        block += payload
    else:
        head |= {"WARC-Profile": _PROFILE, "WARC-Refers-To": _record_id(first, digest), "WARC-Refers-To-Page-ID": str(first)}
        if first_url is not None:
            head["WARC-Refers-To-Target-URI"] = _field(first_url)
    head |= {"Content-Type": "application/http; msgtype=response", "Content-Length": str(len(block))}
    text = "WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head.items()) + "\r\n"
    z = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)
    return z.compress(text.encode() + block + b"\r\n\r\n") + z.flush()


@dataclass
class Capture:
    page_id: int | None
    record_type: str
    payload: bytes
    payload_bytes: int
    payload_digest: str
    refers_to: int | None


def parse(member: bytes) -> Capture:
    """A record from its gzip member; a response's payload is checked against its digest."""
    raw = zlib.decompress(member, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    size = int(re.search(rb"Content-Length: (\d+)", http)[1])
    digest = fields["WARC-Payload-Digest"].removeprefix("sha1:")
    if fields["WARC-Type"] == "response" and (size != len(payload) or _digest(payload) != digest):
        raise ValueError(f"damaged record {fields['WARC-Record-ID']}")
    number = lambda k: int(fields[k]) if k in fields else None
    return Capture(number("WARC-Page-ID"), fields["WARC-Type"], payload, size, digest, number("WARC-Refers-To-Page-ID"))


def revisits(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """page_id, html_hash, first, first_url of every page whose payload a smaller page_id has."""

    def run(batches):
        for b in batches:
            payloads = as_bytes(b.column(2))
            yield batch_of({"page_id": ("long", b.column(0)), "url": ("string", b.column(1)), "html_hash": ("long", b.column(3)), "digest": ("binary", [hashlib.sha1(x).digest() for x in payloads]), "size": ("long", [len(x) for x in payloads])})

    html = F.col("html").cast("string")
    narrow = materialize(pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), html, F.xxhash64(html).alias("h")).mapInArrow(run, "page_id long, url string, html_hash long, digest binary, size long"), "payloads")
    some = narrow.where(F.col("size") >= least_bytes)
    groups = materialize(some.groupBy("digest").agg(F.min("page_id").alias("first"), F.min_by("url", "page_id").alias("first_url"), F.count(F.lit(1)).alias("n")).where("n > 1 and first is not null"), "payload-groups")
    return join_groups(some.select("page_id", "html_hash", "digest"), groups, "digest", narrow.count(), "n", outer=False).where("page_id <> first").select("page_id", "html_hash", "first", "first_url").distinct()


def write_archives(pages: DataFrame, base: str, least_bytes: int = 0) -> DataFrame:
    """Write all pages as records under the URI ``base``; the captures: key, page_id, file, offset, length."""
    ship_package(pages.sparkSession)
    html = F.col("html").cast("string")
    rows = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), html.alias("html"), F.xxhash64(html).alias("html_hash"))
    known = materialize(revisits(pages, least_bytes), "revisits")

    def run(batches):
        store, root = pa.fs.FileSystem.from_uri(base)
        store.create_dir(root, recursive=True)
        sink, name, at = None, f"pages-{uuid.uuid4().hex}.warc.gz", 0
        for b in batches:
            if not b.num_rows:
                continue
            if sink is None:
                sink = store.open_output_stream(f"{root}/{name}", compression=None)
            keys, offsets, lengths = [], [], []
            for page_id, url, payload, first, first_url in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), as_bytes(b.column(2)), b.column(3).to_pylist(), b.column(4).to_pylist(), strict=True):
                member = record(page_id, url, payload, _digest(payload), first, first_url)
                sink.write(member)
                keys.append(url_key(url))
                offsets.append(at)
                lengths.append(len(member))
                at += len(member)
            yield batch_of({"key": ("string", keys), "page_id": ("long", b.column(0)), "file": ("string", [name] * len(keys)), "offset": ("long", offsets), "length": ("long", lengths)})
        if sink is not None:
            sink.close()

    joined = rows.join(known, ["page_id", "html_hash"], "left").select("page_id", "url", "html", "first", "first_url")
    return materialize(joined.mapInArrow(run, "key string, page_id long, file string, offset long, length long"), "captures")


def build_index(captures: DataFrame, base: str, block_lines: int = BLOCK_LINES) -> DataFrame:
    """Sort the captures into compressed blocks under ``base``; the directory: first_key, file, offset, length, lines."""
    ship_package(captures.sparkSession)

    def run(batches):
        store, root = pa.fs.FileSystem.from_uri(base)
        store.create_dir(root, recursive=True)
        sink, name, at, lines, first = None, f"index-{uuid.uuid4().hex}.gz", 0, [], []

        def block():
            nonlocal at, lines
            z = zlib.compressobj(6, zlib.DEFLATED, 31)
            data = z.compress("".join(lines).encode()) + z.flush()
            sink.write(data)
            row = batch_of({"first_key": ("string", [lines[0].split(" ", 1)[0]]), "file": ("string", [name]), "offset": ("long", [at]), "length": ("long", [len(data)]), "lines": ("int", [len(lines)])})
            at += len(data)
            lines = []
            return row

        for b in batches:
            for key, page, file, offset, length in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if sink is None:
                    sink = store.open_output_stream(f"{root}/{name}", compression=None)
                lines.append(f"{key} {json.dumps({'page': page, 'file': file, 'offset': offset, 'length': length})}\n")
                if len(lines) == block_lines:
                    yield block()
        if lines:
            yield block()
        if sink is not None:
            sink.close()

    ordered = captures.repartitionByRange(shuffle_width(captures.sparkSession), "key", "page_id").sortWithinPartitions("key", "page_id")
    return materialize(ordered.mapInArrow(run, "first_key string, file string, offset long, length long, lines int"), "index-directory")


def _block_lines(store, root: str, file: str, offset: int, length: int) -> list[str]:
    with store.open_input_file(f"{root}/{file}") as f:
        return zlib.decompress(f.read_at(length, offset), 31).decode().splitlines()


def lookup(directory: DataFrame, base: str, url: str) -> list[dict]:
    """The captures of one URL: the blocks that may hold its key, then a binary search inside each."""
    key = url_key(url)
    same = directory.where(F.col("first_key") == key).collect()
    before = directory.where(F.col("first_key") < key).orderBy(F.desc("first_key"), F.desc("file"), F.desc("offset")).limit(1).collect()
    store, root = pa.fs.FileSystem.from_uri(base)
    found = []
    for r in [*before, *same]:
        lines = _block_lines(store, root, r.file, r.offset, r.length)
        at = bisect.bisect_left(lines, f"{key} ")
        while at < len(lines) and lines[at].startswith(f"{key} "):
            found.append(json.loads(lines[at].split(" ", 1)[1]))
            at += 1
    return found


def fetch(base: str, capture: dict) -> Capture:
    """Read one record by its range."""
    store, root = pa.fs.FileSystem.from_uri(base)
    with store.open_input_file(f"{root}/{capture['file']}") as f:
        return parse(f.read_at(capture["length"], capture["offset"]))


def read_archives(directory: DataFrame, base: str) -> DataFrame:
    """Every capture that the index names: page_id, payload_bytes, payload_digest, record_type, refers_to.

    Blocks give the ranges; these are dealt by archive and read in order of place, neighbours in one read.
    """

    def ranges(batches):
        store, root = pa.fs.FileSystem.from_uri(base)
        for b in batches:
            for file, offset, length in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                rows = [json.loads(x.split(" ", 1)[1]) for x in _block_lines(store, root, file, offset, length)]
                yield batch_of({k: (t, [r[k] for r in rows]) for k, t in (("file", "string"), ("offset", "long"), ("length", "long"))})

    def run(batches):
        store, root = pa.fs.FileSystem.from_uri(base)
        name, source, held, start = None, None, b"", 0
        for b in batches:
            out = []
            for file, offset, length in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if file != name:
                    if source is not None:
                        source.close()
                    name, source, held, start = file, store.open_input_file(f"{root}/{file}"), b"", 0
                if not start <= offset <= offset + length <= start + len(held):
                    held, start = source.read_at(max(length, READ_AHEAD), offset), offset
                out.append(parse(held[offset - start : offset - start + length]))
            yield batch_of({"page_id": ("long", [c.page_id for c in out]), "payload_bytes": ("long", [c.payload_bytes for c in out]), "payload_digest": ("string", [c.payload_digest for c in out]), "record_type": ("string", [c.record_type for c in out]), "refers_to": ("long", [c.refers_to for c in out])})

    width = shuffle_width(directory.sparkSession)
    found = directory.select("file", "offset", "length").repartition(width).mapInArrow(ranges, "file string, offset long, length long")
    dealt = found.repartition(width, "file").sortWithinPartitions("file", "offset")
    return dealt.mapInArrow(run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")


def round_trip(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """Write all pages as archives in the shared folder, index them, and describe the records read back."""
    base = scratch(pages.sparkSession, "warc")
    return read_archives(build_index(write_archives(pages, base, least_bytes), base), base)
