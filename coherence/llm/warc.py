"""WARC: normalise monolithic gzip files to one member per record, with an offset index.

A monolithic file is one gzip stream over many records: no record can be read
without inflating all before it.  The normaliser inflates the stream once,
front to back, cuts it at record borders (header block, blank line,
Content-Length bytes, two line ends), deflates each record as a gzip member of
its own, and writes beside it a sidecar ``.idx`` of one line a record: offset,
length, type, id and target URI.  A record can then be read by seeking.

Inflation is streamed in CHUNK pieces and a record is deflated and written as
its bytes arrive, and index rows leave in batches, so memory is bounded by one
header block plus a few CHUNK.  Files are written under a temporary name and
renamed when whole, first the index and then the archive, so an archive that is
there has its index, and a task that runs twice after the loss of an executor
leaves one complete file.  The name of an output is the hash of its input's full
path before its base name, so inputs of equal base names stay apart.

Edge cases: input that is already in members, or has trailing empty lines, is
normalised the same; empty files give an empty file and index; a truncated or
damaged stream keeps its whole records and says so in ``error``; so does a
record without Content-Length, from which on nothing can be cut.  Null paths are
left out, repeated ones are read once, other columns are ignored, and an empty
table of paths gives an empty index.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib

import pyarrow as pa
import pyarrow.fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

CHUNK, LEVEL = 1 << 20, 6
#: Index rows sent at a time.
ROWS = 10_000
SCHEMA = "file string, output string, record long, offset long, length long, content_length long, type string, record_id string, uri string, error string"


def inflate(source):
    """Bytes of all gzip members of a file object, piece by piece; an error where the last one is cut short."""
    d, open_member = zlib.decompressobj(31), False
    while data := source.read(CHUNK):
        while data:
            out, open_member = d.decompress(data, CHUNK), True
            if out:
                yield out
            if d.eof:
                data = d.unused_data.lstrip(b"\0")
                d, open_member = zlib.decompressobj(31), False
            else:
                data = d.unconsumed_tail
    tail = d.flush()
    if tail:
        yield tail
    if open_member:
        raise zlib.error("truncated stream")


class _Reader:
    """Lines and spans of an inflated stream."""

    def __init__(self, source):
        self.pieces, self.held, self.broken, self.ended = inflate(source), b"", None, False

    def more(self) -> bool:
        try:
            piece = next(self.pieces, b"")
        except zlib.error as e:
            self.broken, piece = str(e), b""
        if not piece:
            self.ended = True
            return False
        self.held += piece
        return True

    def header(self) -> bytes | None:
        """A header block with its blank line; None at the end."""
        while True:
            self.held = self.held.lstrip(b"\r\n")
            at = self.held.find(b"\r\n\r\n")
            if at >= 0:
                block, self.held = self.held[: at + 4], self.held[at + 4 :]
                return block
            if not self.more():
                return None

    def body(self, n: int):
        """The next n bytes, piece by piece; fewer where the stream ends."""
        while n:
            if not self.held and not self.more():
                return
            part, self.held = self.held[:n], self.held[n:]
            n -= len(part)
            yield part


def fields(block: bytes) -> dict[str, str]:
    lines = block.decode("utf-8", "replace").split("\r\n")[1:]
    return {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in lines if line)}


def normalise_stream(source, sink):
    """Rewrite ``source`` into ``sink``; yields (offset, length, content length, fields, error) per record, and a last row with an error if any.

    With an error, ``sink`` may go on after the last whole record with part of a member.
    """
    reader, offset = _Reader(source), 0
    while (block := reader.header()) is not None:
        f = fields(block)
        if not f.get("content-length", "").isdigit():
            yield offset, 0, 0, f, "no content length"
            return
        size = int(f["content-length"])
        z = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)
        length, seen = 0, 0

        def put(data):
            nonlocal length
            if data:
                sink.write(data)
                length += len(data)

        put(z.compress(block))
        for part in reader.body(size):
            put(z.compress(part))
            seen += len(part)
        if seen < size:
            yield offset, 0, seen, f, reader.broken or "truncated record"
            return
        put(z.compress(b"\r\n\r\n"))
        put(z.flush())
        yield offset, length, size, f, None
        offset += length
    if reader.broken or reader.held:
        yield offset, 0, 0, {}, reader.broken or "truncated record"


def _filesystem(path: str):
    """File system and inner path of a URI or a plain path."""
    return pa.fs.FileSystem.from_uri(path if "://" in path or not path.startswith("file:") else "file://" + path.removeprefix("file:"))


def output_name(path: str) -> str:
    """Name of the normalised copy: unlike for unlike paths, whatever their base names."""
    return hashlib.sha256(path.encode()).hexdigest()[:16] + "-" + path.rsplit("/", 1)[-1]


def normalise_file(path: str, folder: str):
    """Normalise one file into ``folder``; yields lists of its index rows."""
    name = output_name(path)
    (src, inner), (dst, out) = _filesystem(path), _filesystem(folder)
    dst.create_dir(out, recursive=True)
    temporary = f"{out}/.{name}.{uuid.uuid4().hex}"
    rows, end, broken = [], 0, False
    with (
        src.open_input_stream(inner, compression=None) as source, dst.open_output_stream(temporary, compression=None) as sink,
        dst.open_output_stream(f"{temporary}.idx", compression=None) as index,
    ):
        for k, (offset, length, size, f, error) in enumerate(normalise_stream(source, sink)):
            r = (path, f"{folder}/{name}", k, offset, length, size, f.get("warc-type"), f.get("warc-record-id"), f.get("warc-target-uri"), error)
            if error is None:
                index.write(" ".join(str(x if x is not None else "-") for x in (r[3], r[4], r[6], r[7], r[8])).encode() + b"\n")
                end = offset + length
            else:
                broken = True
            rows.append(r)
            if len(rows) >= ROWS:
                yield rows
                rows = []
    if broken:
        # Part of a member may follow the whole records: they alone are copied.
        with dst.open_input_stream(temporary, compression=None) as whole, dst.open_output_stream(f"{temporary}.cut", compression=None) as sink:
            while end:
                data = whole.read(min(CHUNK, end))
                sink.write(data)
                end -= len(data)
        dst.delete_file(temporary)
        temporary, index_at = f"{temporary}.cut", f"{temporary}.idx"
    else:
        index_at = f"{temporary}.idx"
    dst.move(index_at, f"{out}/{name}.idx")
    dst.move(temporary, f"{out}/{name}")
    if rows:
        yield rows


def read_record(path: str, offset: int, length: int) -> tuple[dict[str, str], bytes]:
    """Fields and content of one record of a normalised file."""
    fs, inner = _filesystem(path)
    with fs.open_input_file(inner) as f:
        f.seek(offset)
        data = zlib.decompress(f.read(length), 31)
    at = data.index(b"\r\n\r\n") + 4
    found = fields(data[:at])
    return found, data[at : at + int(found["content-length"])]


def normalise(paths: DataFrame, folder: str, path: str = "path") -> DataFrame:
    """Index of the normalised copies in ``folder`` of the files in column ``path``; a few files a task (dealt in turn, as a key would let AQE merge them into one), nulls left out, repeats once."""
    spark = paths.sparkSession

    def run(batches):
        for b in batches:
            for p in b["path"].to_pylist():
                for rows in normalise_file(p, folder):
                    yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), _TYPES)], names=_NAMES)

    base = paths.select(F.col(path).alias("path")).where("path is not null").distinct().repartition(int(spark.conf.get("spark.sql.shuffle.partitions")))
    return base.mapInArrow(common.lean(run), SCHEMA)


_NAMES = [x.split()[0] for x in SCHEMA.split(", ")]
_TYPES = [pa.string() if x.endswith("string") else pa.int64() for x in SCHEMA.split(", ")]


def record(page_id: int, url: str, html: str) -> bytes:
    """A WARC response record."""
    page = (html or "").encode()
    head = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(page)
    target = (url or "").replace("\r", "%0D").replace("\n", "%0A").replace(" ", "%20")
    return (
        f"WARC/1.0\r\nWARC-Type: response\r\nWARC-Target-URI: {target}\r\nWARC-Record-ID: <urn:page:{page_id}>\r\n"
        f"Content-Type: application/http; msgtype=response\r\nContent-Length: {len(head) + len(page)}\r\n\r\n"
    ).encode() + head + page + b"\r\n\r\n"


def write_monolithic(pages: DataFrame, folder: str) -> DataFrame:
    """(path) of one monolithic gzip WARC file per partition of ``pages``."""

    def run(batches):
        from pyspark import TaskContext

        fs, out = _filesystem(folder)
        fs.create_dir(out, recursive=True)
        name = f"part-{TaskContext.get().partitionId():05d}.warc.gz"
        temporary, n = f"{out}/.{name}.{uuid.uuid4().hex}", 0
        z = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)
        with fs.open_output_stream(temporary, compression=None) as sink:
            for b in batches:
                for r in zip(b["page_id"].to_pylist(), b["url"].to_pylist(), b["html"].to_pylist()):
                    sink.write(z.compress(record(*r)))
                    n += 1
            sink.write(z.flush())
        fs.move(temporary, f"{out}/{name}")
        yield pa.record_batch([pa.array([f"{folder}/{name}"]), pa.array([n])], names=["path", "n"])

    return pages.select("page_id", "url", "html").mapInArrow(common.lean(run), "path string, n long").select("path")


def query(spark, sf_dir):
    """Pages are archived as monolithic files first, as the given tables hold no WARC file; then all files are normalised."""
    base = common.shared_path(spark, "warc")
    files = common.table(write_monolithic(common.load(spark, sf_dir, "pages"), f"{base}/raw"), "warc-files")
    return normalise(files, f"{base}/normal")
