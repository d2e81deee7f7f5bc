"""WARC archives: write, normalise a monolithic gzip, read back by offset index.

An archive written as one gzip stream can only be read from its start. The normaliser
inflates such a stream once, in pieces, cuts it into records as their headers say, writes each
record as a gzip member of its own and notes (record, offset, length) in a sidecar
index, so that any record can be read alone.

Archives are rows (archive, content) of a table in the shared folder: Spark's writers
commit them, so lost or repeated tasks leave no half files, and any store Spark writes to will do.
`export` puts them into files where a plain file system is mounted.

Payloads never move: digests alone are grouped, and the digests that several pages share come back to the
scan, broadcast where they are counted to be few, else joined by digest, copies of the commonest apart.
Python holds one slice of records and one archive at a time.

Records of equal payload of at least `LEAST_REVISIT` bytes: that with the smallest page_id is the response,
others are revisits without a body; rows that share that page_id and payload are all responses. Null html is an empty payload, a null page_id
is written as "-" and comes last among equals (null if all are). Empty tables give no archive and no row.
Other columns aren't read.
"""

from __future__ import annotations

import hashlib
import re
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, table

LEAST_REVISIT = 100
#: Payload bytes after which a task begins a new archive.
ARCHIVE_BYTES = 16 << 20
#: Records, or payload bytes, that Python holds as objects of its own at a time.
SLICE_ROWS, SLICE_BYTES = 64, 4 << 20
#: Up to so many shared digests (about 60 bytes each) are broadcast. Beyond, those of over HOT pages are, at most one in HOT pages.
BROADCAST_DIGESTS, HOT = 500_000, 100_000
_STAMP = "2024-01-01T00:00:00Z"
_LENGTH = re.compile(rb"\r\nContent-Length: *(\d+)", re.I)


def record(page_id, url, payload: bytes, digest: str, refers_to) -> bytes:
    """One WARC/1.1 record; a revisit has headers only, with its payload's size and digest in them."""
    name = "-" if page_id is None else page_id
    head = [
        "WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{name}>", f"WARC-Date: {_STAMP}",
        f"WARC-Target-URI: {re.sub(r'[\x00-\x20]', lambda m: f'%{ord(m[0]):02X}', url or '')}", f"WARC-Payload-Digest: sha256:{digest}", f"WARC-Payload-Length: {len(payload)}",
        "Content-Type: text/html; charset=utf-8",
    ]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
        payload = b""
    return ("\r\n".join([*head, f"Content-Length: {len(payload)}"]) + "\r\n\r\n").encode() + payload + b"\r\n\r\n"


def parse(data: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = data.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
    return fields, rest[:int(fields["Content-Length"])]


def records_in(stream: bytes, step: int = 1 << 16):
    """Records of a gzip stream of any number of members, inflated once, a step at a time."""
    held, at, need, fed, rest = bytearray(), 0, None, 0, b""
    inflate = zlib.decompressobj(31)
    view = memoryview(stream)
    while True:
        while True:
            if need is None:
                end = held.find(b"\r\n\r\n", at)
                if end < 0:
                    break
                need = end + 8 - at + int(_LENGTH.search(held, at, end)[1])
            if len(held) - at < need:
                break
            yield bytes(held[at:at + need])
            at, need = at + need, None
        del held[:at]
        at = 0
        if inflate.eof:
            fed, rest = fed - len(inflate.unused_data), b""
            inflate = zlib.decompressobj(31)
        if not rest:
            rest = view[fed:fed + step]
            fed += len(rest)
        if rest:
            held += inflate.decompress(rest, 8 * step)
            rest = inflate.unconsumed_tail
        elif more := inflate.flush():
            held += more
        else:
            break
    if held:
        raise ValueError("the stream ends within a record")


def normalise(stream: bytes, level: int = 1) -> tuple[bytes, list[tuple[int, int]]]:
    """The records as members of their own, and each member's (offset, length)."""
    out, index, at = [], [], 0
    for data in records_in(stream):
        z = zlib.compressobj(level, wbits=31)
        member = z.compress(data) + z.flush()
        out.append(member)
        index.append((at, len(member)))
        at += len(member)
    return b"".join(out), index


def first_of_payload(pages: DataFrame) -> DataFrame:
    """(digest, first, n): the smallest page_id of each payload that several pages share."""
    same = pages.where(F.col("size") >= LEAST_REVISIT).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n"))
    return same.where("n > 1")


def _referred(pages: DataFrame, scratch: Scratch, most: int, hot: int) -> DataFrame:
    """pages with `first` of their digest, null where it is its only page; no digest's pages meet in one task."""
    shared = scratch.save(first_of_payload(pages.select("page_id", "digest", "size")), "shared")
    if shared.count() <= most:
        return pages.join(F.broadcast(shared.drop("n")), "digest", "left")
    common, rare = shared.where(F.col("n") > hot), shared.where(F.col("n") <= hot)
    pages = pages.join(F.broadcast(common.select("digest", F.col("first").alias("_common"))), "digest", "left")
    # Pages of a common payload need no second look; they are dealt by page instead of by digest.
    deal = F.when(F.col("_common").isNull(), F.col("digest")).otherwise(F.concat(F.lit("-"), F.xxhash64("page_id").cast("string")))
    found = pages.withColumn("_deal", deal).join(rare.select(F.col("digest").alias("_deal"), F.col("first").alias("_rare")), "_deal", "left")
    return found.withColumn("first", F.coalesce("_common", "_rare")).drop("_deal", "_common", "_rare")


def _slices(batch: pa.RecordBatch, *names: str):
    """Tuples of the named columns, of which few are Python objects at a time."""
    for at in range(0, batch.num_rows, SLICE_ROWS):
        yield from zip(*(batch.column(c).slice(at, SLICE_ROWS).to_pylist() for c in names))


def write(pages: DataFrame, scratch: Scratch, most: int = BROADCAST_DIGESTS, hot: int = HOT) -> DataFrame:
    """(archive, content): monolithic archives of pages(page_id, url, html)."""
    payload = F.coalesce("html", F.lit("")).cast("binary")
    pages = pages.select("page_id", "url", payload.alias("payload"), F.sha2(payload, 256).alias("digest"), F.octet_length(payload).alias("size"))
    pages = _referred(pages, scratch, most, hot)
    refers = F.when(F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first")), F.col("first"))

    def run(batches):
        from pyspark import TaskContext

        task, number, z, out, held = TaskContext.get().partitionId(), 0, None, [], 0
        archive = lambda: pa.RecordBatch.from_arrays([pa.array([task << 20 | number]), pa.array([b"".join([*out, z.flush()])])], names=["archive", "content"])
        for b in batches:
            for page_id, url, data, digest, to in _slices(b, "page_id", "url", "payload", "digest", "refers_to"):
                z = z or zlib.compressobj(1, wbits=31)
                out.append(z.compress(record(page_id, url, data, digest, to)))
                held += len(data)
                if held >= ARCHIVE_BYTES:
                    yield archive()
                    number, z, out, held = number + 1, None, [], 0
        if z:
            yield archive()

    return pages.select("page_id", "url", "payload", "digest", refers.alias("refers_to")).mapInArrow(run, "archive long, content binary")


def normalised(archives: DataFrame) -> DataFrame:
    """(archive, content, sidecar): record-wise archives and their index of (offset, length)."""
    kind = pa.list_(pa.struct([("offset", pa.int64()), ("length", pa.int64())]))

    def run(batches):
        for b in batches:
            for archive, stream in zip(b.column("archive").to_pylist(), b.column("content")):
                content, index = normalise(stream.as_buffer())
                sidecar = pa.array([[{"offset": x, "length": y} for x, y in index]], kind)
                yield pa.RecordBatch.from_arrays([pa.array([archive]), pa.array([content]), sidecar], names=["archive", "content", "sidecar"])
    return archives.mapInArrow(run, "archive long, content binary, sidecar array<struct<offset:long,length:long>>")


RECORD = {"page_id": "long", "url": "string", "payload_bytes": "long", "payload_digest": "string", "record_type": "string", "refers_to": "long", "payload": "binary"}
_KINDS = {"long": pa.int64(), "string": pa.string(), "binary": pa.binary()}


def read(archives: DataFrame, columns: tuple[str, ...] = tuple(RECORD)) -> DataFrame:
    """The named columns of each record, inflated alone at its offset; of revisits, sizes and digests are those of the full payload."""
    def rows_of(content: memoryview, sidecar: list[dict]):
        for e in sidecar:
            fields, payload = parse(zlib.decompress(content[e["offset"]:e["offset"] + e["length"]], 31))
            kind, digest = fields["WARC-Type"], fields["WARC-Payload-Digest"].removeprefix("sha256:")
            size = int(fields["WARC-Payload-Length"])
            if kind == "response" and (hashlib.sha256(payload).hexdigest(), len(payload)) != (digest, size):
                raise ValueError(f"record {fields['WARC-Record-ID']} doesn't match its digest")
            name = [None if x in ("", "-") else int(x) for x in (fields[k][10:-1] if k in fields else "" for k in ("WARC-Record-ID", "WARC-Refers-To"))]
            whole = {"page_id": name[0], "url": fields["WARC-Target-URI"], "payload_bytes": size, "payload_digest": digest, "record_type": kind, "refers_to": name[1], "payload": payload if kind == "response" else None}
            yield [whole[c] for c in columns], len(payload) if "payload" in columns else 0

    def run(batches):
        batch = lambda rows: pa.RecordBatch.from_arrays([pa.array(c, _KINDS[RECORD[n]]) for n, c in zip(columns, zip(*rows))], names=list(columns))
        for b in batches:
            for k in range(b.num_rows):
                held, weight = [], 0
                for row, size in rows_of(memoryview(b.column("content")[k].as_buffer()), b.column("sidecar")[k].as_py()):
                    held.append(row)
                    weight += size + 1000
                    if weight >= SLICE_BYTES:
                        yield batch(held)
                        held, weight = [], 0
                if held:
                    yield batch(held)
    return archives.mapInArrow(run, ", ".join(f"{c} {RECORD[c]}" for c in columns))


def export(archives: DataFrame, folder: str) -> DataFrame:
    """Write normalised archives and sidecars as files of a file system mounted on every executor; (file, records)."""
    def run(batches):
        import json
        import os

        for b in batches:
            for archive, content, sidecar in zip(*(b.column(c).to_pylist() for c in ("archive", "content", "sidecar"))):
                os.makedirs(folder, exist_ok=True)
                path = f"{folder}/{archive:012d}.warc.gz"
                for name, data in ((path, content), (f"{path}.idx", "".join(json.dumps(e) + "\n" for e in sidecar).encode())):
                    with open(f"{name}.{os.getpid()}", "wb") as f:
                        f.write(data)
                    os.replace(f.name, name)
                yield pa.RecordBatch.from_arrays([pa.array([path]), pa.array([len(sidecar)], pa.int64())], names=["file", "records"])
    return archives.mapInArrow(run, "file string, records long")


def load(spark: SparkSession, folder: str) -> DataFrame:
    """(archive, content) of *.warc.gz files, monolithic or not, for `normalised`."""
    return spark.read.format("binaryFile").option("pathGlobFilter", "*.warc.gz").load(folder).select(F.xxhash64("path").alias("archive"), "content")


def op3_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "warc")
    archives = scratch.save(write(table(spark, sf_dir, "pages").select("page_id", "url", "html"), scratch), "monolithic")
    clean = scratch.save(normalised(archives), "members")
    scratch.drop("members")
    return read(clean, ("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"))
