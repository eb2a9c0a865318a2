"""WARC archives with revisits, and a reader that salvages damaged ones.

Each record is a gzip member of its own. The reader checks lengths, digests and
gzip checksums; where a check fails it looks for the next gzip member that opens
with a version line, or, in plain archives, for the next version line, goes on
there, and reports the bytes in between as a quarantined gap.
"""

from __future__ import annotations

import hashlib
import re
import uuid
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import HOT_SHARE, materialize, scratch_path, ship, text_or_empty

VERSION = b"WARC/1.1"
_LINE = re.compile(rb"WARC/1\.[01]\r\n")
_GZIP = b"\x1f\x8b\x08"
#: Repeated payloads that aren't hot are broadcast up to so many (80 bytes each).
BROADCAST_ROWS = 500_000
#: A file is closed when it holds so many bytes; the next record opens another.
ROLL_BYTES = 64 << 20
SMALL = 100


# one record -----------------------------------------------------------------


def build_record(page_id, url, payload: bytes, digest: str, refers_to, revisit: bool) -> bytes:
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if revisit else http + payload
    named = "null" if page_id is None else str(page_id)
    head = [
        ("WARC-Type", "revisit" if revisit else "response"),
        ("WARC-Record-ID", f"<urn:x-page:{named}>"),
        ("WARC-Date", "1970-01-01T00:00:00Z"),
        ("WARC-Target-URI", re.sub(r"[\r\n]", " ", url or "urn:x-page:" + named)),
        ("WARC-Payload-Digest", f"sha256:{digest}"),
        ("WARC-Block-Digest", f"sha256:{hashlib.sha256(block).hexdigest()}"),
        ("X-Payload-Length", str(len(payload))),
    ]
    if revisit:
        head.append(("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"))
        head.append(("WARC-Refers-To", f"<urn:x-page:{refers_to}>"))
    head += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    return VERSION + b"\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head).encode() + b"\r\n" + block + b"\r\n\r\n"


def gzip_member(record: bytes, level: int = 1) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(record) + z.flush()


class Damaged(ValueError):
    pass


def parse_record(data, at: int = 0):
    """(header dict, block, end) of the record at `at`; Damaged if a check fails."""
    m = _LINE.match(data, at)
    if not m:
        raise Damaged("no version line")
    stop = data.find(b"\r\n\r\n", m.end() - 2)
    if stop < 0:
        raise Damaged("the header doesn't end")
    head = {}
    try:
        for line in bytes(data[m.end() : stop]).decode().split("\r\n"):
            k, sep, v = line.partition(":")
            if not sep:
                raise Damaged("a header line has no colon")
            head[k.strip().lower()] = v.strip()
        size = int(head["content-length"])
    except (UnicodeDecodeError, KeyError, ValueError) as e:
        raise Damaged(str(e)) from None
    start, end = stop + 4, stop + 4 + size
    if size < 0 or bytes(data[end : end + 4]) != b"\r\n\r\n":
        raise Damaged("the block doesn't end where its length says")
    block = bytes(data[start:end])
    want = head.get("warc-block-digest", "")
    if want.startswith("sha256:") and hashlib.sha256(block).hexdigest() != want[7:]:
        raise Damaged("the block has another digest")
    return head, block, end + 4


def inflate_member(data, at: int):
    """(record bytes, end) of the gzip member at `at`."""
    z = zlib.decompressobj(31)
    out, pos, step = [], at, 1 << 16
    try:
        while not z.eof:
            part = data[pos : pos + step]
            if not part:
                raise Damaged("a gzip member is cut off")
            out.append(z.decompress(part))
            pos += len(part)
    except zlib.error as e:
        raise Damaged(str(e)) from None
    return b"".join(out), pos - len(z.unused_data)


def _opens(data, at: int) -> bool:
    try:
        return zlib.decompressobj(31).decompress(data[at : at + 512], 16).startswith(b"WARC/1.")
    except zlib.error:
        return False


class _Places:
    """Where a gzip member or a plain record may begin; each stretch of bytes is searched
    once, however many checks fail."""

    def __init__(self, data: bytes):
        self.data, self.member, self.line = data, -1, -1

    def after(self, at: int) -> int:
        end = len(self.data)
        if self.member < at:
            z = at
            while (z := self.data.find(_GZIP, z)) >= 0 and not _opens(self.data, z):
                z += 1
            self.member = z if z >= 0 else end
        if self.line < at:
            m = _LINE.search(self.data, at)
            self.line = m.start() if m else end
        return min(self.member, self.line)


def salvage(data: bytes):
    """Yield ("record", start, end, header, block) and ("gap", start, end, reason)."""
    at, gap, why, places = 0, None, "", _Places(data)
    while at < len(data):
        try:
            if data[at : at + 3] == _GZIP:
                raw, end = inflate_member(data, at)
                head, block, used = parse_record(raw)
                if used != len(raw):
                    raise Damaged("more than a record in a gzip member")
            else:
                head, block, end = parse_record(data, at)
        except Damaged as e:
            if gap is None:
                gap, why = at, str(e)
            at = places.after(at + 1)
            continue
        if gap is not None:
            yield "gap", gap, at, why
            gap = None
        yield "record", at, end, head, block
        at = end
    if gap is not None:
        yield "gap", gap, len(data), why


# tables ---------------------------------------------------------------------


def plan_records(pages: DataFrame, small: int = SMALL) -> DataFrame:
    """page_id, url, payload, digest, refers_to: of records with equal payloads of at
    least `small` bytes all but that with the smallest id refer to it. Very large
    groups are joined by broadcast, of which there are fewer than HOT_SHARE."""
    html = text_or_empty("html")
    rows = pages.select(
        F.col("page_id").cast("bigint").alias("page_id"), F.col("url").cast("string").alias("url"), F.encode(html, "UTF-8").alias("payload"), F.sha2(html, 256).alias("digest")
    )
    big = F.octet_length("payload") >= small
    first = rows.where(big).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n"))
    first = materialize(first.where("n > 1"), "repeated-payloads")
    total, hot = pages.count(), F.col("n") * HOT_SHARE
    # payloads stay where they are unless there are very many repeated ones
    near = rows.join(F.broadcast(first.where(hot > total).select("digest", F.col("first").alias("hot_first"))), "digest", "left")
    rest = first.where(hot <= total).select("digest", F.col("first").alias("rest_first"))
    if rest.count() <= BROADCAST_ROWS:
        rest = F.broadcast(rest)
    refers = F.when(big, F.coalesce("hot_first", "rest_first"))
    return near.join(rest, "digest", "left").select(
        "page_id", "url", "payload", "digest", F.when(refers != F.col("page_id"), refers).alias("refers_to")
    )


def _write(folder: str, compress: bool, roll: int):
    def run(batches):
        from pyarrow import fs

        store, base = fs.FileSystem.from_uri(folder)
        out, path, held, n = None, None, 0, 0
        done = []

        def close():
            nonlocal out
            if out is not None:
                out.close()
                done.append((path, n, held))
                out = None

        for b in batches:
            for row in b.to_pylist():
                if out is None or held >= roll:
                    close()
                    # a name of its own for each attempt: only committed ones are listed
                    path, held, n = f"{base}/{uuid.uuid4().hex}.warc" + ".gz" * compress, 0, 0
                    out = store.open_output_stream(path, compression=None)
                rec = build_record(row["page_id"], row["url"], row["payload"], row["digest"], row["refers_to"], row["refers_to"] is not None)
                rec = gzip_member(rec) if compress else rec
                out.write(rec)
                held, n = held + len(rec), n + 1
        close()
        if done:
            p, k, size = zip(*done)
            yield pa.RecordBatch.from_arrays([pa.array(p), pa.array(k, pa.int64()), pa.array(size, pa.int64())], ["path", "records", "bytes"])

    return run


def write_archives(pages: DataFrame, folder: str, compress: bool = True, roll: int = ROLL_BYTES) -> DataFrame:
    """Write every page into archives under the shared `folder` (a URI that pyarrow
    can open) and return the stored list of files: path, records, bytes. Files of
    attempts that were lost are in no list. Null html is an empty payload, null ids and
    urls are left out of their headers, repeated rows are all written, other columns
    aren't; an empty table makes no file."""
    spark = pages.sparkSession
    ship(spark)
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).mkdirs(path)
    listed = plan_records(pages).mapInArrow(_write(folder, compress, roll), "path string, records bigint, bytes bigint")
    out = materialize(listed, "archives")
    out._folder = folder
    return out


RECORDS = "path string, start bigint, stop bigint, gap string, page_id bigint, record_type string, refers_to bigint, payload_bytes bigint, payload_digest string, url string, payload binary"


def _page(urn: str | None):
    m = re.fullmatch(r"<urn:x-page:(-?\d+)>", urn or "")
    return int(m[1]) if m else None


def _read(folder: str, payloads: bool):
    import pyarrow as pa

    schema = pa.schema([("path", pa.string()), ("start", pa.int64()), ("stop", pa.int64()), ("gap", pa.string()), ("page_id", pa.int64()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("url", pa.string()), ("payload", pa.binary())])

    def length(head):
        given = head.get("x-payload-length", "")  # only our own revisits tell
        return int(given) if given.isdigit() else None

    def record(path, item):
        if item[0] == "gap":
            return {"path": path, "start": item[1], "stop": item[2], "gap": item[3]}
        _, start, stop, head, block = item
        kind = head.get("warc-type")
        out = {"path": path, "start": start, "stop": stop, "page_id": _page(head.get("warc-record-id")), "record_type": kind, "url": head.get("warc-target-uri")}
        if kind == "revisit":
            digest = head.get("warc-payload-digest", "").partition(":")[2]
            return out | {"refers_to": _page(head.get("warc-refers-to")), "payload_bytes": length(head), "payload_digest": digest}
        payload = block.partition(b"\r\n\r\n")[2]
        return out | {"payload_bytes": len(payload), "payload_digest": hashlib.sha256(payload).hexdigest(), "payload": payload if payloads else None}

    def run(batches):
        from pyarrow import fs

        store, _ = fs.FileSystem.from_uri(folder)
        for b in batches:
            for path in b.column(0).to_pylist():
                with store.open_input_file(path) as f:
                    data = f.read()  # a file holds ROLL_BYTES and one record at most
                rows, held = [], 0
                for item in salvage(data):
                    rows.append(record(path, item))
                    held += item[2] - item[1]
                    if held > 4 << 20 or len(rows) >= 2000:
                        yield pa.RecordBatch.from_pylist(rows, schema)
                        rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema)

    return run


def read_archives(files: DataFrame, folder: str, payloads: bool = True) -> DataFrame:
    """All records, and a row with `gap` for each quarantined stretch of bytes. Fields that
    a record of other software lacks are null: its page id, and the length of a revisit's
    payload. Repeated records are all returned; an empty list of files gives no rows."""
    ship(files.sparkSession)
    return files.select("path").mapInArrow(_read(folder, payloads), RECORDS)


def round_trip(pages: DataFrame, folder: str | None = None) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of every page,
    read back. Null html counts as empty; null ids never are referred to as null
    (the smallest id that is not null counts); rows that repeat an id are all
    written, those of the referred id as responses; other columns are left out."""
    folder = folder or scratch_path(pages.sparkSession, "warc")
    files = write_archives(pages, folder)
    return read_archives(files, folder, payloads=False).where("gap is null").select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
