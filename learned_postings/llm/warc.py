"""WARC archives: writing, revisit records, and the normaliser of whole-file gzip streams.

A monolithic archive is one gzip stream around all records, so no record can be
read without inflating what stands before it. The normaliser inflates such a
stream once, writes every record as a gzip member of its own, and leaves a sidecar
index of member offsets, by which a record is read with one ranged read.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from hashlib import sha256

import pyarrow as pa
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import new_path, stored

CRLF = b"\r\n"


@dataclass(frozen=True)
class WarcConfig:
    least_revisit: int = 100  # payloads of fewer bytes are always responses
    level: int = 1  # of gzip
    date: str = "2024-01-01T00:00:00Z"


def _block(payload: bytes, size: int) -> bytes:
    """HTTP response: Content-Length is that of the full payload, also where a revisit leaves it out."""
    return b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % size + payload


def record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, cfg: WarcConfig) -> bytes:
    """A response record, or a revisit without payload if refers_to is given."""
    block = _block(payload if refers_to is None else b"", len(payload))
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>",
        f"WARC-Date: {cfg.date}",
        "WARC-Target-URI: " + (url or "").replace("\r", "%0D").replace("\n", "%0A"),
        f"WARC-Payload-Digest: sha256:{digest}",
        "Content-Type: application/http; msgtype=response",
    ]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    head += [f"Content-Length: {len(block)}", "", ""]
    return "\r\n".join(head).encode() + block + CRLF + CRLF


class RecordReader:
    """Cuts a stream of inflated bytes into records, holding no more than one record and one read."""

    def __init__(self):
        self.held = bytearray()

    def feed(self, data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
        """Yield (headers, whole record) of every record that is complete."""
        self.held += data
        while True:
            end = self.held.find(b"\r\n\r\n")
            if end < 0:
                return
            lines = bytes(self.held[:end]).decode().split("\r\n")
            if not lines[0].startswith("WARC/"):
                raise ValueError(f"not a WARC record: {lines[0][:60]!r}")
            headers = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
            size = end + 4 + int(headers["content-length"]) + 4
            if len(self.held) < size:
                return
            yield headers, bytes(self.held[:size])
            del self.held[:size]


def normalise(source: Iterator[bytes], sink, level: int = 1) -> Iterator[dict]:
    """Inflate a whole-file gzip stream once; write each record to sink as its own member.

    Yields index entries: id, offset and length of the member, inflated length. A
    source that has several members already is read through all of them. A broken
    stream raises.
    """
    inflate, reader, at = zlib.decompressobj(31), RecordReader(), 0
    started = False
    for data in source:
        while data:
            started = True
            out = inflate.decompress(data)
            data = b""
            if inflate.eof:
                data, inflate = inflate.unused_data, zlib.decompressobj(31)
                started = bool(data)
            for headers, whole in reader.feed(out):
                pack = zlib.compressobj(level, zlib.DEFLATED, 31)
                member = pack.compress(whole) + pack.flush()
                sink.write(member)
                yield {"id": headers.get("warc-record-id", ""), "offset": at, "length": len(member), "inflated": len(whole)}
                at += len(member)
    if started or reader.held:
        raise ValueError("the stream ends inside a member or a record")


def parse(whole: bytes) -> dict:
    """Fields of one record, with its HTTP payload."""
    ((headers, _),) = list(RecordReader().feed(whole))
    block = whole[whole.index(b"\r\n\r\n") + 4 : -4]
    cut = block.index(b"\r\n\r\n") + 4
    http = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in block[: cut - 4].decode().split("\r\n")[1:])}
    return {"headers": headers, "payload": block[cut:], "full_length": int(http["content-length"])}


def _place(uri: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(uri)


def _write(folder: str, cfg: WarcConfig):
    """Write the rows of a task as one monolithic archive; yields its name.

    The file is written under the attempt's name and moved when whole, so a lost
    or repeated attempt leaves no half archive.
    """

    def run(batches):
        ctx = TaskContext.get()
        store, root = _place(folder)
        store.create_dir(root, recursive=True)
        name = f"part-{ctx.partitionId():06d}"
        mine = f"{root}/.{name}-{ctx.taskAttemptId()}"
        n = 0
        with store.open_output_stream(mine, compression=None) as sink:
            pack = zlib.compressobj(cfg.level, zlib.DEFLATED, 31)
            for b in batches:
                urls, html = b.column(1), b.column(2)
                ids, digests, refers = (b.column(k).to_pylist() for k in (0, 3, 4))
                for i in range(b.num_rows):
                    payload = (html[i].as_py() or "").encode()
                    sink.write(pack.compress(record(ids[i], urls[i].as_py(), payload, digests[i], refers[i], cfg)))
                    n += 1
            sink.write(pack.flush())
        store.move(mine, f"{root}/{name}.mono.warc.gz")
        if n:
            yield pa.RecordBatch.from_pydict({"archive": [name], "records": [n]})

    return run


def _normalise(folder: str, cfg: WarcConfig):
    """Archive names -> index rows; writes <name>.warc.gz and the sidecar <name>.idx beside the source."""

    def run(batches):
        store, root = _place(folder)
        for b in batches:
            for name in b.column(0).to_pylist():
                mine = f"{root}/.{name}-{TaskContext.get().taskAttemptId()}"
                index = []
                with store.open_input_stream(f"{root}/{name}.mono.warc.gz", compression=None) as source, store.open_output_stream(mine, compression=None) as sink:
                    for entry in normalise(iter(lambda: source.read(1 << 20), b""), sink, cfg.level):
                        index.append(entry)
                store.move(mine, f"{root}/{name}.warc.gz")
                with store.open_output_stream(mine + ".idx", compression=None) as sink:
                    sink.write("".join(json.dumps(e) + "\n" for e in index).encode())
                store.move(mine + ".idx", f"{root}/{name}.idx")
                yield pa.RecordBatch.from_pydict({"archive": [name], "records": [len(index)]})

    return run


def _read(folder: str):
    """Archive names -> records, each by a ranged read of its member."""
    schema = pa.schema([("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("archive", pa.string()), ("member_offset", pa.int64()), ("member_length", pa.int64())])

    def number(x: str):
        x = x.removeprefix("<urn:page:").removesuffix(">")
        return int(x) if x else None

    def run(batches):
        store, root = _place(folder)
        for b in batches:
            for name in b.column(0).to_pylist():
                rows = []
                with store.open_input_file(f"{root}/{name}.idx") as f:
                    index = [json.loads(x) for x in f.read().splitlines()]
                with store.open_input_file(f"{root}/{name}.warc.gz") as f:
                    for e in index:
                        f.seek(e["offset"])
                        r = parse(zlib.decompress(f.read(e["length"]), 31))
                        h, payload = r["headers"], r["payload"]
                        if h["warc-type"] == "response":
                            size, digest, to = len(payload), sha256(payload).hexdigest(), None
                            if h["warc-payload-digest"] != f"sha256:{digest}":
                                raise ValueError(f"payload of {h['warc-record-id']} differs from its digest")
                        else:
                            size, digest, to = r["full_length"], h["warc-payload-digest"].removeprefix("sha256:"), number(h["warc-refers-to"])
                        rows.append((number(h["warc-record-id"]), size, digest, h["warc-type"], to, name, e["offset"], e["length"]))
                        if len(rows) == 5000:
                            yield pa.RecordBatch.from_arrays([pa.array(c, f_.type) for c, f_ in zip(zip(*rows), schema)], schema=schema)
                            rows = []
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f_.type) for c, f_ in zip(zip(*rows), schema)], schema=schema)

    return run


def write_archives(pages: DataFrame, folder: str, cfg: WarcConfig = WarcConfig()) -> DataFrame:
    """Write pages (page_id, url, html) as monolithic archives; returns (archive, records), stored."""
    p = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce("html", F.lit("")).alias("html"))
    p = p.withColumn("digest", F.sha2(F.col("html").cast("binary"), 256))
    size = F.octet_length("html")
    # Digests narrow first: the page that holds the response of each payload.
    first = p.where((size >= cfg.least_revisit) & F.col("page_id").isNotNull()).groupBy("digest").agg(F.min("page_id").alias("response"), F.count("*").alias("n"))
    first = first.where("n > 1").select("digest", "response")
    rows = p.join(first, "digest", "left")
    refers = F.when((size >= cfg.least_revisit) & (F.col("page_id") != F.col("response")), F.col("response"))
    rows = rows.select("page_id", "url", "html", "digest", refers.alias("refers_to"))
    # The partitions of the join are the archives: adaptive execution sizes them and splits hot payloads.
    return stored(rows.mapInArrow(_write(folder, cfg), "archive string, records long"), "archives")


def normalise_archives(archives: DataFrame, folder: str, cfg: WarcConfig = WarcConfig()) -> DataFrame:
    """Rewrite each archive with one member a record and a sidecar index; an archive is one task's work."""
    n = max(1, archives.count())
    return stored(archives.select("archive").repartitionByRange(n, "archive").mapInArrow(_normalise(folder, cfg), "archive string, records long"), "normalised")


def read_archives(archives: DataFrame, folder: str) -> DataFrame:
    """Records of normalised archives: page_id, payload_bytes, payload_digest, record_type, refers_to, archive, member_offset, member_length."""
    n = max(1, archives.count())
    return archives.select("archive").repartitionByRange(n, "archive").mapInArrow(_read(folder), "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, archive string, member_offset long, member_length long")


def round_trip(pages: DataFrame, cfg: WarcConfig = WarcConfig()) -> DataFrame:
    """Write pages, normalise the archives, read them back by their index.

    A null html is an empty payload, a null url an empty one. Of records of equal
    payload (cfg.least_revisit bytes at least) the smallest page_id is the response,
    and so are all rows that repeat that id; rows without page_id are responses. An
    empty table gives no records; other columns are not read.
    """
    folder = new_path(pages.sparkSession, "warc")
    return read_archives(normalise_archives(write_archives(pages, folder, cfg), folder, cfg), folder)
