"""WARC archives: a writer with revisit records and a salvage reader.

Writing. Payload digests decide first: of equal payloads of at least ``least`` bytes the record of the largest id is a response and the
others are revisits that name it. Each task writes its rows into archives of a bounded size, every record a gzip member of its own.

Salvage reading. A record counts if its version line, headers and length parse, its block ends where it says and the block's digest agrees;
a record without a digest counts only in a plain file or in a member that inflates with a valid check sum. After a failed check
the reader searches for the next place where a member or a version line begins and a record is valid again, in the file as well as in what a member
inflates to, goes on from there and logs the bytes between as quarantined. So one bad record of a member of many costs that record, and a
member that breaks off keeps what came before.

Scale. One small aggregation by digest and one join that carries the payloads, by id and digest; archives are at most ``ARCHIVE_BYTES`` of raw
records (more only for one larger record), so a reading task holds one archive. A member is inflated in steps; what is held of it is one record,
or what follows a record that has no digest or a length that was never reached. Rows of a hot digest are spread by AQE's skew join.

Defined results. Null payload: empty payload. With equal ids among equal payloads each of them is a response. Null ids sort
first and never win unless alone; their record has a reserved number. Empty table: no archive, no rows. Extra columns are not read.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut, shared_dir

ARCHIVE_BYTES = 4 << 20
#: Bytes that are inflated at once.
STEP = 1 << 20
CRLF = b"\r\n"
MEMBER, VERSION = b"\x1f\x8b\x08", b"WARC/1."
#: Fixed values of the format.
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: The number that stands for a null id, beyond all 64-bit ids.
NO_ID = 1 << 127


def record_id(page_id: int | None) -> str:
    """A record's URI; the id can be read back from it."""
    return f"<urn:uuid:{uuid.UUID(int=NO_ID if page_id is None else page_id % (1 << 64))}>"


def page_of(uri: str) -> int | None:
    """The id in a record's URI; null for the reserved number and for URIs of other writers."""
    try:
        number = uuid.UUID(uri.strip("<>").removeprefix("urn:uuid:")).int
    except ValueError:
        return None
    return None if number >= 1 << 64 else number - (1 << 64) if number >= 1 << 63 else number


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record(kind: str, headers: list[tuple[str, str]], block: bytes) -> bytes:
    lines = [b"WARC/1.1", b"WARC-Type: " + kind.encode()]
    lines += [f"{name}: {value}".encode() for name, value in headers]
    lines += [f"WARC-Block-Digest: sha1:{base32_sha1(block)}".encode(), f"Content-Length: {len(block)}".encode()]
    return CRLF.join(lines) + CRLF + CRLF + block + CRLF + CRLF


def member(raw: bytes) -> bytes:
    packer = zlib.compressobj(1, zlib.DEFLATED, 31)
    return packer.compress(raw) + packer.flush()


def page_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, is_response: bool) -> bytes:
    target = (url or "about:blank").replace("\r", "%0D").replace("\n", "%0A")
    headers = [
        ("WARC-Record-ID", record_id(page_id)),
        ("WARC-Target-URI", target),
        ("WARC-Date", "1970-01-01T00:00:00Z"),
        ("WARC-Payload-Digest", "sha1:" + base32_sha1(payload)),
        ("Content-Type", "application/http; msgtype=response"),
    ]
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    if is_response:
        return record("response", headers, http + payload)
    return record("revisit", [*headers, ("WARC-Refers-To", record_id(refers_to)), ("WARC-Profile", REVISIT_PROFILE)], http)


@dataclass(frozen=True)
class Record:
    kind: str
    headers: dict[str, str]
    block: bytes


@dataclass(frozen=True)
class Gap:
    """Quarantined bytes. ``member`` is -1 for bytes of the file, else the place of the member whose inflated bytes are meant."""

    start: int
    end: int
    reason: str
    member: int = -1


class Short(ValueError):
    """The bytes end before the record does."""


def parse_record(data, at: int = 0, sure: bool = True) -> tuple[Record, int]:
    """The record that begins at ``at`` and where it ends; ValueError with the failed check.

    Where nothing else vouches for the bytes (``sure`` is false) the block must have a digest.
    """
    if data[at : at + len(VERSION)] != VERSION:
        raise Short("no version line") if len(data) - at < len(VERSION) and VERSION.startswith(bytes(data[at:])) else ValueError("no version line")
    head = data.find(CRLF + CRLF, at)
    if head < 0:
        raise Short("no end of headers")
    lines = bytes(data[at:head]).decode("utf-8", "replace").split("\r\n")[1:]
    headers: dict[str, str] = {}
    last = ""
    for line in lines:
        if line[:1] in (" ", "\t") and last:
            headers[last] += " " + line.strip()
            continue
        name, colon, value = line.partition(":")
        if not colon:
            raise ValueError("bad header line")
        last = name.lower()
        headers[last] = value.strip()
    length = headers.get("content-length", "")
    if not (length.isascii() and length.isdigit()):
        raise ValueError("no content length")
    begin, end = head + 4, head + 4 + int(length)
    if len(data) < end + 4:
        raise Short("block is cut off")
    if data[end : end + 4] != CRLF + CRLF:
        raise ValueError("block does not end where it should")
    block = bytes(data[begin:end])
    known = headers.get("warc-block-digest", "")
    if known.startswith("sha1:"):
        if known[5:] != base32_sha1(block):
            raise ValueError("block digest differs")
    elif not sure:
        raise ValueError("nothing vouches for the block")
    return Record(headers.get("warc-type", ""), headers, block), end + 4


def inflated(data: memoryview, at: int) -> Iterator[tuple[bytes, int, str]]:
    """What the gzip member at ``at`` inflates to, in steps: bytes, where the reading stands, and why it ended ("" before the end, "whole" at a valid one)."""
    unpack, step = zlib.decompressobj(31), 1 << 16
    part = b""
    while True:
        if not part:
            part = bytes(data[at : at + step])
            if not part:
                yield b"", at, "member is cut off"
                return
        before = unpack.copy()
        try:
            out = unpack.decompress(part, STEP)
        except zlib.error as e:
            # Byte by byte, all that comes before the fault.
            out = bytearray()
            try:
                for byte in part:
                    out += before.decompress(bytes([byte]))
            except zlib.error:
                pass
            yield bytes(out), at, f"member: {e}"
            return
        at += len(part) - len(unpack.unconsumed_tail) - len(unpack.unused_data)
        part = unpack.unconsumed_tail
        if unpack.eof:
            yield out, at, "whole"
            return
        yield out, at, ""


class Reader:
    """Records and gaps of bytes that arrive in steps, searched for the next valid record after a failed check."""

    def __init__(self, member: int = -1):
        self.held, self.base, self.at, self.lost, self.why, self.member, self.records = bytearray(), 0, 0, -1, "", member, 0

    def _gap(self, end: int) -> Iterator[Gap]:
        if self.lost >= 0 and end > self.lost:
            yield Gap(self.lost, end, self.why, self.member)
        self.lost = -1

    def read(self, more: bytes, last: bool, sure: bool) -> Iterator[Record | Gap]:
        """``last``: no more bytes come. ``sure``: the bytes had a valid check sum."""
        self.held += more
        while self.at < len(self.held):
            try:
                record, end = parse_record(self.held, self.at, sure)
            except ValueError as e:
                if isinstance(e, Short) and not last:
                    break
                if not sure and not last and str(e).startswith("nothing"):
                    break
                if self.lost < 0:
                    self.lost, self.why = self.base + self.at, str(e)
                nearest = self.held.find(VERSION, self.at + 1)
                if nearest < 0:
                    # A version line may have begun at the very end.
                    self.at = len(self.held) if last else max(self.at, len(self.held) - len(VERSION) + 1)
                    break
                self.at = nearest
                continue
            yield from self._gap(self.base + self.at)
            self.records += 1
            yield record
            self.at = end
        if last:
            yield from self._gap(self.base + len(self.held))
        del self.held[: self.at]
        self.base, self.at = self.base + self.at, 0


def _member(view: memoryview, at: int) -> Iterator[Record | Gap | tuple[int, str]]:
    """Records and inner gaps of the member at ``at``, and last where it ends and why."""
    reader = Reader(at)
    for out, end, why in inflated(view, at):
        yield from reader.read(out, why != "", why == "whole")
    yield end, why


def salvage(data: bytes) -> Iterator[Record | Gap]:
    """All valid records of an archive, plain or by members, and the byte gaps between them.

    The gaps inside a whole member are listed after its records; a broken member is one gap of the file up to the next valid place,
    whatever records it gave before it broke.
    """
    view, at, lost, why = memoryview(data), 0, -1, ""
    while at < len(data):
        problem = ""
        if data[at : at + 3] == MEMBER:
            gaps, kept, end = [], 0, at
            for x in _member(view, at):
                if isinstance(x, Record):
                    if lost >= 0:
                        yield Gap(lost, at, why)
                        lost = -1
                    kept += 1
                    yield x
                elif isinstance(x, Gap):
                    gaps.append(x)
                else:
                    end, problem = x
            # What begins like a member amid lost bytes counts as one only if it has a record.
            if problem == "whole" and (kept or lost < 0):
                yield from gaps
                at = end
                continue
            problem += f", {kept} records kept" if kept else ""
        else:
            try:
                record, end = parse_record(data, at)
            except ValueError as e:
                problem = str(e)
            else:
                if lost >= 0:
                    yield Gap(lost, at, why)
                    lost = -1
                yield record
                at = end
                continue
        if lost < 0:
            lost, why = at, problem
        nexts = [x for x in (data.find(MEMBER, at + 1), data.find(VERSION, at + 1)) if x >= 0]
        at = min(nexts, default=len(data))
    if lost >= 0:
        yield Gap(lost, len(data), why)


def decide(pages: DataFrame, least: int = 0, id_col: str = "page_id", payload_col: str = "html") -> DataFrame:
    """``pages`` rows as ``id, url, payload, refers_to, is_response``."""
    # SHA-1 in hex is made by the engine; only digests are grouped.
    payload = F.coalesce(F.col(payload_col), F.lit(""))
    url = F.col("url") if "url" in pages.columns else F.lit(None).cast("string")
    rows = pages.select(F.col(id_col).alias("id"), url.alias("url"), payload.alias("payload"))
    keys = cut(rows.select("id", F.octet_length("payload").alias("size"), F.unhex(F.sha1(F.col("payload").cast("binary"))).alias("digest")).filter(F.col("size") >= least))
    best = keys.groupBy("digest").agg(F.max("id").alias("best"))
    revisits = keys.join(best, "digest").filter(F.col("id").isNull() & F.col("best").isNotNull() | (F.col("id") < F.col("best")))
    revisits = revisits.select(F.col("id").alias("_id"), F.col("digest").alias("_digest"), F.col("best").alias("refers_to")).dropDuplicates()
    own = rows.withColumn("own", F.unhex(F.sha1(F.col("payload").cast("binary"))))
    joined = own.join(revisits.hint("shuffle_hash"), F.col("id").eqNullSafe(F.col("_id")) & (F.col("own") == F.col("_digest")), "left")
    return joined.select("id", "url", "payload", "refers_to", F.col("refers_to").isNull().alias("is_response"))


def archives(decided: DataFrame) -> DataFrame:
    """``archive, content`` rows: archives of gzip members with about ``ARCHIVE_BYTES`` of raw records each."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[bytes] = []
        held = 0

        def flush() -> pa.RecordBatch:
            content = member(record("warcinfo", [("WARC-Record-ID", f"<urn:uuid:{uuid.UUID(int=NO_ID + 1)}>"), ("WARC-Date", "1970-01-01T00:00:00Z")], b"format: WARC File Format 1.1\r\n")) + b"".join(out)
            name = hashlib.sha256(content).hexdigest()[:24] + ".warc.gz"
            return pa.RecordBatch.from_arrays([pa.array([name]), pa.array([content], pa.binary())], names=["archive", "content"])

        for batch in batches:
            columns = [batch.column(i) for i in range(5)]
            for i in range(batch.num_rows):
                page_id, url, payload, refers_to, is_response = (x[i].as_py() for x in columns)
                raw = page_record(page_id, url, payload.encode(), refers_to, is_response)
                out.append(member(raw))
                held += len(raw)
                if held >= ARCHIVE_BYTES:
                    yield flush()
                    out, held = [], 0
        if out:
            yield flush()

    return decided.select("id", "url", "payload", "refers_to", "is_response").mapInArrow(write, "archive string, content binary")


#: What salvaged archives give: a row per record or gap.
SALVAGED = T.StructType(
    [
        T.StructField(name, kind)
        for name, kind in (
            ("archive", T.StringType()), ("page_id", T.LongType()), ("payload_bytes", T.LongType()), ("payload_digest", T.StringType()), ("record_type", T.StringType()), ("refers_to", T.LongType()),
            ("record_id", T.StringType()), ("target_uri", T.StringType()), ("gap_start", T.LongType()), ("gap_end", T.LongType()), ("gap_member", T.LongType()), ("reason", T.StringType()),
        )
    ]
)


def described(x: Record | Gap) -> tuple:
    """The row of a record or gap, without the archive's name."""
    if isinstance(x, Gap):
        return (None, None, None, "gap", None, None, None, x.start, x.end, x.member, x.reason)
    http = x.headers.get("content-type", "").startswith("application/http")
    head, split, body = x.block.partition(CRLF + CRLF)
    payload = body if http and split else x.block
    size, digest, refers = len(payload), base32_sha1(payload), None
    if x.kind == "revisit":
        fields = dict(line.lower().split(b":", 1) for line in head.split(CRLF)[1:] if b":" in line)
        stated = fields.get(b"content-length", b"").strip()
        size = int(stated) if stated.isdigit() else None
        digest = x.headers.get("warc-payload-digest", "").removeprefix("sha1:") or None
        refers = page_of(x.headers.get("warc-refers-to", ""))
    uri = x.headers.get("warc-record-id", "")
    return (page_of(uri), size, digest, x.kind, refers, uri, x.headers.get("warc-target-uri"), None, None, None, None)


def read_records(stored: DataFrame, content_col: str = "content", name_col: str = "archive") -> DataFrame:
    """Salvages archives: the ``archive, content`` table, or Spark's ``binaryFile`` source with ``name_col="path"``.

    One row per record of any type (``page_id, payload_bytes, payload_digest, record_type, refers_to, record_id, target_uri``), where a record
    of another writer has no ``page_id``, and one per quarantined gap (``record_type = 'gap'``, ``gap_start, gap_end, gap_member, reason``).
    """

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64() if isinstance(f.dataType, T.LongType) else pa.string() for f in SALVAGED.fields]
        for batch in batches:
            for i in range(batch.num_rows):
                name = batch.column(0)[i].as_py()
                rows = [(name, *described(x)) for x in salvage(batch.column(1)[i].as_py() or b"")]
                columns = list(zip(*rows)) or [()] * len(kinds)
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], names=SALVAGED.names)

    return stored.select(name_col, content_col).mapInArrow(read, SALVAGED)


def store(pages: DataFrame, folder: str | None = None, least: int = 0, id_col: str = "page_id", payload_col: str = "html") -> DataFrame:
    """Writes the archives as a table in ``folder`` (by default one of its own in the shared folder) and opens it."""
    spark = pages.sparkSession
    folder = folder or f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    archives(decide(pages, least, id_col, payload_col)).write.mode("overwrite").parquet(folder)
    return spark.read.schema("archive string, content binary").parquet(folder)


def round_trip(pages: DataFrame, least: int = 0) -> DataFrame:
    """Writes all pages as archives and reads them back."""
    back = read_records(store(pages, least=least)).filter(F.col("record_type").isin("response", "revisit"))
    return back.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def write_files(stored: DataFrame, folder: str) -> DataFrame:
    """Sink: every archive as a file in ``folder``, a URI that pyarrow's file systems know; returns ``archive, bytes``."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        system, root = fs.FileSystem.from_uri(folder)
        system.create_dir(root, recursive=True)
        for batch in batches:
            names, sizes = [], []
            for i in range(batch.num_rows):
                name, content = batch.column(0)[i].as_py(), batch.column(1)[i].as_py()
                with system.open_output_stream(f"{root}/{name}", compression=None) as file:
                    file.write(content)
                names.append(name)
                sizes.append(len(content))
            yield pa.RecordBatch.from_arrays([pa.array(names), pa.array(sizes, pa.int64())], names=["archive", "bytes"])

    return stored.select("archive", "content").mapInArrow(write, "archive string, bytes long")
