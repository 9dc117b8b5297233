"""WARC archives: write pages as records, normalise monolithic gzip files record by record, read back through the index.

Pages of one payload are one response and revisits of it.  Archives first come as one gzip stream each, as crawls often hold
them; the normaliser inflates such a stream once, front to back, and writes every record as a gzip member of its own, with a
sidecar index of (offset, length, target).  The reader seeks to members by that index.
"""

from __future__ import annotations

import base64
import hashlib
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace

VERSION = b"WARC/1.1"
DATE = "2024-01-01T00:00:00Z"
REVISIT = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_TEN, _NONE = 0x7061676500000000, 0x6E756C6C00000000  # upper halves of record ids: page with id, page without


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_id(page_id: int | None) -> str:
    x = f"{_NONE if page_id is None else _TEN:016x}{(page_id or 0) & (2**64 - 1):016x}"
    return f"<urn:uuid:{x[:8]}-{x[8:12]}-{x[12:16]}-{x[16:20]}-{x[20:]}>"


def page_of(uuid: str) -> int | None:
    x = uuid.strip("<>").removeprefix("urn:uuid:").replace("-", "")
    low = int(x[16:], 16)
    return None if int(x[:16], 16) == _NONE else low - (low >> 63 << 64)


def record(page_id: int | None, url: str | None, payload: bytes, payload_digest: str, refers_to: int | None) -> bytes:
    """One WARC record; a revisit has the HTTP header but no payload, and states the payload's size in an extension field."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    revisit = refers_to is not None
    block = http if revisit else http + payload
    head = [f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {record_id(page_id)}", f"WARC-Date: {DATE}", f"WARC-Payload-Digest: sha1:{payload_digest}", f"X-Payload-Length: {len(payload)}"]
    if url is not None:
        head.append("WARC-Target-URI: " + url.replace("\r", "%0D").replace("\n", "%0A"))
    if revisit:
        head += [f"WARC-Profile: {REVISIT}", f"WARC-Refers-To: {record_id(refers_to)}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return VERSION + b"\r\n" + "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def split_records(chunks: Iterator[bytes]) -> Iterator[bytes]:
    """Whole records from an inflated stream that comes in pieces."""
    held = bytearray()
    need = None
    for piece in chunks:
        held += piece
        while True:
            if need is None:
                end = held.find(b"\r\n\r\n")
                if end < 0:
                    break
                if not held.startswith(b"WARC/"):
                    raise ValueError("no WARC record where one should begin")
                lines = bytes(held[:end]).split(b"\r\n")
                size = next(int(x.split(b":", 1)[1]) for x in lines if x.lower().startswith(b"content-length:"))
                need = end + 4 + size + 4
            if len(held) < need:
                break
            yield bytes(held[:need])
            del held[:need]
            need = None
    if held:
        raise ValueError("the stream ends inside a record")


def inflate(stream: object, size: int = 1 << 20) -> Iterator[bytes]:
    """A gzip file of one or many members, inflated once from front to back in pieces of bounded size."""
    z = zlib.decompressobj(31)
    while data := stream.read(size):
        while data:
            if z.eof:
                z = zlib.decompressobj(31)
            yield z.decompress(data, size)
            while z.unconsumed_tail:
                yield z.decompress(z.unconsumed_tail, size)
            data = z.unused_data


def gzip_member(data: bytes, level: int) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


def headers(raw: bytes) -> tuple[dict[str, str], int]:
    end = raw.index(b"\r\n\r\n")
    return {k.strip().lower(): v.strip() for k, v in (x.split(":", 1) for x in raw[:end].decode().split("\r\n")[1:])}, end + 4


def normalise(source: str, target: str, store: object, level: int = 6, attempt: str = "") -> int:
    """Rewrites one archive with a member for each record, and target.idx: a line 'offset length record-id' for each.

    Both are written under names of the attempt's own and renamed when whole, so attempts of one task don't meet in a file.
    """
    at, lines, part = 0, [], f".{attempt}.part"
    with store.open_input_stream(source, compression=None) as f, store.open_output_stream(target + part, compression=None) as out:
        for raw in split_records(inflate(f)):
            member = gzip_member(raw, level)
            lines.append(f"{at} {len(member)} {headers(raw)[0]['warc-record-id']}\n")
            out.write(member)
            at += len(member)
    with store.open_output_stream(target + ".idx" + part, compression=None) as out:
        out.write("".join(lines).encode())
    store.move(target + part, target)
    store.move(target + ".idx" + part, target + ".idx")
    return len(lines)


def write_archives(pages: DataFrame, uri: str, max_bytes: int = 1 << 28, level: int = 1) -> DataFrame:
    """Writes records (page_id, url, html, refers_to) to gzip archives of one stream each under uri: (path, n_records).

    An archive is begun whenever max_bytes of records are in the last.  Names hold the task's partition, so a task that runs
    again replaces its own archives.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(uri)
        store.create_dir(root, recursive=True)
        context = TaskContext.get()
        done, out, z, size, n = [], None, None, 0, 0

        def close() -> None:
            out.write(z.flush())
            out.close()
            name = f"{root}/pages-{context.partitionId():06d}-{len(done):04d}.warc.gz"
            store.move(f"{root}/.{context.taskAttemptId()}.part", name)
            done.append((name, n))

        for b in batches:
            for page_id, url, html, refers in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if out is None:
                    out, z, size, n = store.open_output_stream(f"{root}/.{context.taskAttemptId()}.part", compression=None), zlib.compressobj(level, zlib.DEFLATED, 31), 0, 0
                payload = (html or "").encode("utf-8", "surrogatepass")
                raw = record(page_id, url, payload, digest(payload), refers)
                out.write(z.compress(raw))
                size, n = size + len(raw), n + 1
                if size >= max_bytes:
                    close()
                    out = None
        if out is not None:
            close()
        yield pa.RecordBatch.from_arrays([pa.array([d[0] for d in done], pa.string()), pa.array([d[1] for d in done], pa.int64())], names=["path", "n_records"])

    return pages.select("page_id", "url", "html", "refers_to").mapInArrow(run, "path string, n_records long")


def normalise_archives(archives: DataFrame, uri: str, level: int = 6) -> DataFrame:
    """Normalises each archive of (path, ...) into one with a member per record and a sidecar index: (path, n_records)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        store, root = fs.FileSystem.from_uri(uri)
        for b in batches:
            paths, counts = [], []
            for source in b.column(0).to_pylist():
                target = source.removesuffix(".warc.gz") + ".members.warc.gz"
                counts.append(normalise(source, target, store, level, str(TaskContext.get().taskAttemptId())))
                paths.append(target)
            yield pa.RecordBatch.from_arrays([pa.array(paths, pa.string()), pa.array(counts, pa.int64())], names=["path", "n_records"])

    return archives.select("path").mapInArrow(run, "path string, n_records long")


def read_archives(archives: DataFrame, uri: str) -> DataFrame:
    """Every record of normalised archives, member by member through the index: (page_id, url, payload_bytes, payload_digest,
    record_type, refers_to, payload).  A response whose payload doesn't have the stated digest or size is an error."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        store, _ = fs.FileSystem.from_uri(uri)
        names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"]
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]
        for b in batches:
            for path in b.column(0).to_pylist():
                with store.open_input_stream(path + ".idx", compression=None) as f:
                    index = [(int(x[0]), int(x[1])) for x in map(bytes.split, f.read().splitlines())]
                with store.open_input_file(path) as f:
                    rows: list[tuple] = []
                    held = 0
                    for offset, length in index:
                        f.seek(offset)
                        raw = zlib.decompress(f.read(length), 31)
                        head, at = headers(raw)
                        block = raw[at:-4]
                        payload = block[block.index(b"\r\n\r\n") + 4 :]
                        stated, size = head["warc-payload-digest"].removeprefix("sha1:"), int(head["x-payload-length"])
                        kind = head["warc-type"]
                        if kind == "response" and (len(payload) != size or digest(payload) != stated):
                            raise ValueError(f"a damaged record in {path} at {offset}")
                        rows.append((page_of(head["warc-record-id"]), head.get("warc-target-uri"), size, stated, kind, page_of(head["warc-refers-to"]) if kind == "revisit" else None, payload))
                        held += len(payload)
                        if held > 1 << 24:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
                            rows, held = [], 0
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

    return archives.select("path").mapInArrow(run, "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary")


def with_revisits(pages: DataFrame, ws: Workspace, min_bytes: int = 0) -> DataFrame:
    """pages with refers_to: for each payload of at least min_bytes the largest page_id is the response, the rest refer to it.

    Null page ids never become what others refer to; a payload that only they have is a response each.  Rows that repeat the
    largest page_id are responses.  Digests are aggregated map-side, so a payload that a third of all pages share moves as one
    row per task; the join back reads a written table, so that Spark can split a skewed key.
    """
    own = pages.select("page_id", "url", "html", F.sha1(F.coalesce(F.col("html"), F.lit("")).cast("binary")).alias("d"))
    shared = own.groupBy("d").agg(F.max("page_id").alias("last"), F.count("*").alias("n"), F.first(F.octet_length(F.coalesce("html", F.lit("")))).alias("size"))
    shared = ws.save(shared.where(f"n > 1 and size >= {int(min_bytes)}").select("d", "last"), "shared")
    out = own.join(shared, "d", "left")
    return out.select("page_id", "url", "html", F.when(~F.col("page_id").eqNullSafe(F.col("last")), F.col("last")).alias("refers_to"))


def round_trip(pages: DataFrame, min_bytes: int = 0, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Writes pages as monolithic archives in the shared folder, normalises them and reads every record back.

    Null html is an empty payload, a null url leaves out the header and comes back null; an empty table gives no row; columns
    other than the three named aren't looked at.
    """
    ws = Workspace(pages.sparkSession, "warc")
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), F.col(html_col).cast("string").alias("html"))
    uri = ws.path("archives")
    uri = uri if "://" in uri else "file://" + uri
    written = ws.save(write_archives(with_revisits(rows, ws, min_bytes), uri), "written")
    spread = lambda df: df.repartition(max(1, written.count()), "path")
    members = ws.save(normalise_archives(spread(written), uri), "members")
    return read_archives(spread(members), uri)
