"""WARC archives: writer, normaliser of monolithic gzip files, sidecar index, reader.

A *monolithic* archive is one gzip stream over the whole file, which cannot be read
from the middle. The normaliser inflates it once, as a stream, writes every record as a
gzip member of its own and records offset and length of each member in an index, so
that single records can be read by range. Archives are files in a shared folder. Each try
of a task names its files anew and returns the names in its index rows; as only the rows of the try that Spark
commits reach the index, files of lost or doubled tries are never read, in whatever order a try got its rows.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvemesh.llm.common import Scratch

MIN_REVISIT_BYTES = 1000
ARCHIVE_BYTES = 16_000_000
HOT_SHARE = 1000
ARCHIVES_A_TASK = 4
LEVEL = 1
_GZIP = 31
_PIECE = 1 << 20
_CRLF = b"\r\n"


def record_bytes(kind: str, record_id: str, uri: str, digest: str, payload: bytes, refers_to: str | None = None) -> bytes:
    """One WARC/1.1 record; a revisit keeps its payload's digest and length but no body."""
    body = b"" if kind == "revisit" else payload
    head = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{record_id}>", f"WARC-Target-URI: {uri}", "WARC-Date: 2024-01-01T00:00:00Z",
        f"WARC-Payload-Digest: sha1:{digest}", f"X-Payload-Length: {len(payload)}",
        *([f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"] if refers_to is not None else []),
        "Content-Type: text/html; charset=utf-8", f"Content-Length: {len(body)}",
    ]
    return _CRLF.join(h.replace("\r", " ").replace("\n", " ").encode("utf-8", "replace") for h in head) + _CRLF * 2 + body + _CRLF * 2


def split_records(chunks: Iterator[bytes]) -> Iterator[bytes]:
    """Whole records from a stream of inflated bytes; only one record is held at a time."""
    held = bytearray()
    need: int | None = None
    for chunk in chunks:
        held += chunk
        while True:
            if need is None:
                at = held.find(b"\r\n\r\n")
                if at < 0:
                    break
                need = at + 8 + int(headers(bytes(held[:at]))["content-length"])
            if len(held) < need:
                break
            yield bytes(held[:need])
            del held[:need]
            need = None
    if held.strip():
        raise ValueError("the archive ends inside a record")


def headers(head: bytes) -> dict[str, str]:
    lines = head.decode("utf-8").split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("no WARC record begins here")
    return {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in lines[1:])}


def inflate(chunks: Iterator[bytes]) -> Iterator[bytes]:
    """Inflate a gzip file of one or many members in bounded pieces."""
    stream = zlib.decompressobj(_GZIP)
    for chunk in chunks:
        while chunk:
            out = stream.decompress(chunk, _PIECE)
            if out:
                yield out
            chunk = stream.unconsumed_tail
            if stream.eof:
                chunk = stream.unused_data
                stream = zlib.decompressobj(_GZIP)
    rest = stream.flush()
    if rest:
        yield rest


def member(data: bytes, level: int = LEVEL) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, _GZIP)
    return z.compress(data) + z.flush()


def _chunks(stream, size: int = _PIECE) -> Iterator[bytes]:
    while data := stream.read(size):
        yield data


class Archive:
    """Writer of one file under a temporary name."""

    def __init__(self, files: pafs.FileSystem, path: str):
        self.files, self.path, self.part = files, path, f"{path}.{uuid.uuid4().hex}.part"
        self.out = files.open_output_stream(self.part, compression=None)
        self.size = 0

    def write(self, data: bytes) -> None:
        self.out.write(data)
        self.size += len(data)

    def close(self) -> None:
        self.out.close()
        self.files.move(self.part, self.path)


def normalise(files: pafs.FileSystem, source: str, target: str) -> list[tuple[str, int, int]]:
    """Rewrite a gzip archive with one member a record. Returns the sidecar index
    ``(record_id, offset, length)``, which is also written beside it as text."""
    index, out = [], Archive(files, target)
    with files.open_input_stream(source, compression=None) as stream:
        for record in split_records(inflate(_chunks(stream))):
            data = member(record)
            at = record.index(b"\r\n\r\n")
            index.append((headers(record[:at])["warc-record-id"].strip("<>").removeprefix("urn:page:"), out.size, len(data)))
            out.write(data)
    out.close()
    side = Archive(files, target + ".idx")
    side.write("".join(f"{r}\t{o}\t{n}\n" for r, o, n in index).encode())
    side.close()
    return index


def read_record(files: pafs.FileSystem, path: str, offset: int, length: int) -> tuple[dict[str, str], bytes]:
    """One record by its place in a normalised archive."""
    with files.open_input_file(path) as f:
        data = zlib.decompress(f.read_at(length, offset), _GZIP)
    at = data.index(b"\r\n\r\n")
    head = headers(data[:at])
    return head, data[at + 4 : at + 4 + int(head["content-length"])]


def plan_records(pages: DataFrame, id_col: str = "page_id", uri_col: str = "url", html_col: str = "html", min_revisit: int = MIN_REVISIT_BYTES) -> DataFrame:
    """``(page_id, uri, payload, digest, refers_to)``: of equal payloads of at least
    ``min_revisit`` bytes all but that with the largest id refer to it.

    Only ids and digests are grouped (with partial maxima). A digest that more than one in ``HOT_SHARE`` of the large pages
    share is one of at most so many, so these are broadcast and no digest gathers its pages in one task; the
    payloads then meet their targets by id and digest. Pages that can't refer to any other aren't joined at all.
    """
    rows = pages.select(F.col(id_col).cast("bigint").alias("page_id"), F.coalesce(F.col(uri_col), F.lit("")).alias("uri"), F.coalesce(F.col(html_col), F.lit("")).cast("binary").alias("payload"))
    rows = rows.withColumn("digest", F.sha1("payload"))
    large = F.col("page_id").isNotNull() & (F.octet_length("payload") >= min_revisit)
    scratch = Scratch(pages.sparkSession, "warc-digests")
    digests = scratch.keep(rows.filter(large).select("page_id", "digest"), "digests")
    shared = digests.groupBy("digest").agg(F.max("page_id").alias("last_id"), F.count("*").alias("n")).filter("n > 1")
    shared = scratch.keep(shared.select(F.col("digest").alias("digest_"), "last_id", "n"), "shared")
    hot = F.col("n") > digests.count() // HOT_SHARE
    refer = (F.col("digest") == F.col("digest_")) & (F.col("page_id") < F.col("last_id"))
    target = ("page_id", "digest", "last_id")
    found = digests.join(F.broadcast(shared.filter(hot)), refer).select(*target).union(digests.join(shared.filter(~hot), refer).select(*target)).distinct()
    found = found.select(F.col("page_id").alias("page_id_"), F.col("digest").alias("digest_"), "last_id")
    joined = rows.filter(large).join(found, (F.col("page_id") == F.col("page_id_")) & (F.col("digest") == F.col("digest_")), "left")
    out = ("page_id", "uri", "payload", "digest")
    return joined.select(*out, F.col("last_id").alias("refers_to")).union(rows.filter(~large).select(*out, F.lit(None).cast("bigint").alias("refers_to")))


def write_archives(plan: DataFrame, folder: str, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Write the planned records as monolithic archives of about ``archive_bytes`` of payload, normalise each at once
    and drop the monolith. Returns the index ``(archive, record_id, offset, length)``."""

    def run(batches):
        from pyspark import TaskContext

        files, root = pafs.FileSystem.from_uri(folder)
        files.create_dir(root, recursive=True)
        part, n, attempt = TaskContext.get().partitionId(), 0, uuid.uuid4().hex
        out = None

        def finish():
            nonlocal out, n
            z, archive = out
            archive.write(z.flush())
            archive.close()
            name = f"part-{part:06d}-{n:04d}-{attempt}.warc.gz"
            index = normalise(files, archive.path, f"{root}/{name}")
            files.delete_file(archive.path)
            out, n = None, n + 1
            return pa.RecordBatch.from_arrays([pa.array([name] * len(index)), pa.array([i[0] for i in index], pa.string()), pa.array([i[1] for i in index], pa.int64()), pa.array([i[2] for i in index], pa.int64())], names=["archive", "record_id", "offset", "length"])

        held = 0
        for batch in batches:
            for page, uri, payload, digest, refers in zip(*(batch.column(k) for k in range(5)), strict=True):
                if out is None:
                    out, held = (zlib.compressobj(LEVEL, zlib.DEFLATED, _GZIP), Archive(files, f"{root}/mono-{part:06d}-{n:04d}-{attempt}.gz")), 0
                body, refers = payload.as_py(), refers.as_py()
                data = record_bytes("response" if refers is None else "revisit", str(page.as_py()), uri.as_py(), digest.as_py(), body, None if refers is None else str(refers))
                out[1].write(out[0].compress(data))
                held += len(data)
                if held >= archive_bytes:
                    yield finish()
        if out is not None:
            yield finish()

    return plan.mapInArrow(run, "archive string, record_id string, offset bigint, length bigint")


def read_archives(spark, folder: str, index: DataFrame) -> DataFrame:
    """Read every archive back through its index:
    ``(page_id, payload_bytes, payload_digest, record_type, refers_to)``. Bodies are checked against their digests."""

    def run(batches):
        files, root = pafs.FileSystem.from_uri(folder)
        kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64())
        for name in (n for batch in batches for n in batch.column(0).to_pylist()):
            out = []
            with files.open_input_file(f"{root}/{name}") as data, files.open_input_stream(f"{root}/{name}.idx", compression=None) as side:
                for line in side.read().decode().splitlines():
                    rid, offset, length = line.split("\t")
                    raw = zlib.decompress(data.read_at(int(length), int(offset)), _GZIP)
                    at = raw.index(b"\r\n\r\n")
                    head = headers(raw[:at])
                    body = raw[at + 4 : at + 4 + int(head["content-length"])]
                    digest = head["warc-payload-digest"].removeprefix("sha1:")
                    if head["warc-type"] == "response" and hashlib.sha1(body).hexdigest() != digest:
                        raise ValueError(f"record {rid} of {name} is damaged")
                    refers = head.get("warc-refers-to", "").strip("<>").removeprefix("urn:page:")
                    out.append((None if rid == "None" else int(rid), int(head["x-payload-length"]), digest, head["warc-type"], int(refers) if refers else None))
            columns = list(zip(*out, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])

    names = index.select("archive").distinct()
    # a number of our own, as names are so small that adaptive execution would put all of them in one task
    names = names.repartition(max(1, -(-names.count() // ARCHIVES_A_TASK)), "archive")
    return names.mapInArrow(run, "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint")


def archive_pages(pages: DataFrame, folder: str | None = None, id_col: str = "page_id", uri_col: str = "url", html_col: str = "html") -> DataFrame:
    """Write, normalise, index and read back every page; one row a page.

    Null html is an empty payload; null urls are empty; a null ``page_id`` is written
    as such and is never the page that others refer to; repeated rows are records of
    their own (equal id and payload: all of them responses, as none has a larger id; one id with two payloads
    is two pages); an empty table gives no rows; other columns are not read.
    """
    scratch = Scratch(pages.sparkSession, "warc")
    folder = folder or scratch.path("archives")
    index = scratch.keep(write_archives(plan_records(pages, id_col, uri_col, html_col), folder), "index")
    return read_archives(pages.sparkSession, folder, index)
