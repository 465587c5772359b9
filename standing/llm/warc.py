"""WARC archives written and read through Spark, with a reader that salvages damaged files.

Writing: a record per row; of records with equal payloads one is a response and the others are revisits. Each
record is a gzip member of its own. Spark's text writer puts the members on any file system under its commit
protocol, with an empty gzip member as the separator, so files are plain record-wise compressed archives and a
lost task leaves nothing behind.

Reading: a member is taken if it decompresses with its checksum, starts with a version line, has the header
fields and a block of the stated length and digest. After a failed check the reader searches for the next valid
member (or, in uncompressed parts and inside members, version line) and goes on there; the bytes between are logged
as quarantined. Of a broken member, what decompresses up to the damage is searched in the same way.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import re
import zlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import dealt_join, drop_at_end, ship_package, work_path, written

MAGIC = b"\x1f\x8b\x08"
VERSION = re.compile(rb"WARC/1\.[01]\r\n")
EMPTY_MEMBER = gzip.compress(b"", mtime=0)
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
RECORD = "file string, at long, stop long, record_id string, record_type string, target_uri string, date string, payload_bytes long, payload_digest string, refers_to string, payload binary, error string"


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_urn(record_id: object) -> str:
    return f"<urn:page:{record_id}>"


def one_line(value: str | None) -> str:
    return "" if value is None else re.sub(r"[\x00-\x1f\x7f]+", " ", value)


def record(kind: str, urn: str, uri: str | None, payload: bytes, digest: str, size: int, refers_to: str | None, date: str) -> bytes:
    """An uncompressed record. A revisit carries the full payload's digest and length but not the payload."""
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    block = head + (payload if kind == "response" else b"")
    fields = [("WARC-Type", kind), ("WARC-Record-ID", urn), ("WARC-Date", date), ("WARC-Target-URI", one_line(uri)), ("Content-Type", "application/http; msgtype=response"), ("WARC-Payload-Digest", f"sha1:{digest}"), ("WARC-Block-Digest", f"sha1:{base32_sha1(block)}")]
    if kind == "revisit":
        fields += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", refers_to or ""), ("X-Full-Payload-Length", str(size))]
    fields.append(("Content-Length", str(len(block))))
    return b"WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields).encode("utf-8", "surrogatepass") + b"\r\n" + block + b"\r\n\r\n"


def with_revisits(pages: DataFrame, *, id_col: str, uri_col: str, payload_col: str, least_bytes: int = 0) -> DataFrame:
    """page_id, uri, payload, sha (hexadecimal), refers_to: the id of the response with an equal payload, null for responses.

    Digests of all rows are counted without payloads; only digests that repeat are joined back.
    """
    own = pages.select(F.col(id_col).alias("page_id"), F.col(uri_col).alias("uri"), F.encode(F.coalesce(F.col(payload_col).cast("string"), F.lit("")), "UTF-8").alias("payload"))
    own = own.withColumn("sha", F.sha1("payload"))
    # Stored, so that few repeats are broadcast and payloads are shuffled only for many; a payload that very many rows share is dealt over tasks.
    same = written(own.where(F.octet_length("payload") >= least_bytes).groupBy("sha").agg(F.max("page_id").alias("largest"), F.count("*").alias("n")).where("n > 1"), "repeated-payloads")
    joined = dealt_join(own, same, ["sha"], ["largest"], count="n", by="page_id")
    return joined.select("page_id", "uri", "payload", "sha", F.expr("case when page_id is null or page_id < largest then largest end").alias("refers_to"))


def write_archives(pages: DataFrame, path: str, *, id_col: str = "page_id", uri_col: str = "url", payload_col: str = "html", least_bytes: int = 0, date: str = "2024-01-01T00:00:00Z", level: int = 6, records_per_file: int = 0) -> None:
    """Write pages to new archive files under path. A null payload is an empty one; a null id gives the record id `null`.

    Of equal payloads the row with the largest id is the response; rows that share that id too are responses all.
    records_per_file bounds the size of files (0: one file per task).
    """
    ship_package(pages.sparkSession)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            made = []
            for i, uri, payload, sha, target in zip(frame["page_id"], frame["uri"], frame["payload"], frame["sha"], frame["refers_to"], strict=True):
                payload, kind = bytes(payload), "response" if target is None else "revisit"
                digest = base64.b32encode(bytes.fromhex(sha)).decode()
                made.append(gzip.compress(record(kind, record_urn(i), uri, payload, digest, len(payload), None if target is None else record_urn(target), date), level, mtime=0))
            yield pd.DataFrame({"member": pd.Series(made, dtype=object)})

    rows = with_revisits(pages, id_col=id_col, uri_col=uri_col, payload_col=payload_col, least_bytes=least_bytes)
    rows = rows.select(F.coalesce(F.col("page_id").cast("string"), F.lit("null")).alias("page_id"), "uri", "payload", "sha", F.col("refers_to").cast("string").alias("refers_to"))
    members = rows.mapInPandas(run, "member binary").select(F.col("member").cast("string").alias("value"))
    members.write.option("lineSep", EMPTY_MEMBER.decode("latin-1")).option("encoding", "ISO-8859-1").option("maxRecordsPerFile", records_per_file).text(path)


def parse_record(data: bytes, at: int = 0) -> tuple[dict[str, str], bytes, int]:
    """Header fields, block and end of the record at a place in data; ValueError says which check failed."""
    if not VERSION.match(data, at):
        raise ValueError("no version line")
    fields: dict[str, str] = {}
    end = data.find(b"\r\n", at)
    while True:  # line by line, so that a broken head costs no more than its sound lines
        begin, end = end + 2, data.find(b"\r\n", end + 2)
        if end < 0:
            raise ValueError("headers without end")
        if end == begin:
            break
        name, colon, value = data[begin:end].partition(b":")
        if not colon:
            raise ValueError("malformed header field")
        fields[name.decode("latin-1").strip().lower()] = value.decode("utf-8", "replace").strip()
    end -= 2
    if not fields.get("content-length", "").isdigit():
        raise ValueError("no content length")
    stop = end + 4 + int(fields["content-length"])
    if data[stop : stop + 4] != b"\r\n\r\n":
        raise ValueError("block of another length")
    block = data[end + 4 : stop]
    stated = fields.get("warc-block-digest", "")
    if stated.startswith("sha1:") and stated[5:] != base32_sha1(block):
        raise ValueError("block digest differs")
    return fields, block, stop + 4


def member_at(data: bytes, at: int) -> tuple[bytes, int, str]:
    """Contents and end of the gzip member at a place, and "" or why it is broken: then all that came out up to the damage."""
    view, step = memoryview(data), 1 << 14
    unpack, made, pos = zlib.decompressobj(31), [], at
    try:
        while not unpack.eof and pos < len(data):
            made.append(unpack.decompress(view[pos : pos + step]))
            pos += step
    except zlib.error as e:
        why = f"broken member: {e}"
    else:
        stop = min(pos, len(data)) - len(unpack.unused_data)
        return b"".join(made), stop, "" if unpack.eof else "member without end"
    # Once more, byte by byte where it failed: a failing call gives nothing of what it has unpacked.
    unpack = zlib.decompressobj(31)
    made = [unpack.decompress(view[at:pos])]
    try:
        while True:
            made.append(unpack.decompress(view[pos : pos + 1]))
            pos += 1
    except zlib.error:
        return b"".join(made), pos, why


class Places:
    """Where the next marker begins, for rising places: each byte is searched once."""

    def __init__(self, data: bytes, marker: bytes) -> None:
        self.data, self.marker, self.at, self.asked = data, marker, -1, -1

    def after(self, at: int) -> int:
        """The first place behind at, the data's end if there is none."""
        if self.at <= at or at < self.asked:
            self.at, self.asked = self.data.find(self.marker, at + 1), at
            if self.at < 0:
                self.at = len(self.data)
        return self.at


def records_in(data: bytes, digests_only: bool = False) -> Iterator[tuple[int, int, dict[str, str] | None, bytes, str]]:
    """As salvage, of uncompressed records. digests_only: a record that states no digest is not trusted."""
    at, bad, why = 0, -1, ""
    while at < len(data):
        try:
            fields, block, stop = parse_record(data, at)
            if digests_only and not fields.get("warc-block-digest", "").startswith("sha1:"):
                raise ValueError("no digest to check")
        except ValueError as e:
            if bad < 0:
                bad, why = at, str(e)
            later = VERSION.search(data, at + 1)
            at = later.start() if later else len(data)
            continue
        if bad >= 0:
            yield bad, at, None, b"", why
            bad = -1
        yield at, stop, fields, block, ""
        at = stop
    if bad >= 0:
        yield bad, len(data), None, b"", why


def salvage(data: bytes) -> Iterator[tuple[int, int, dict[str, str] | None, bytes, str]]:
    """(start, end, fields, block, "") of each good record and (start, end, None, b"", why) of each quarantined gap.

    Inside a member the places are the member's, and why names the bytes of its contents. A record out of a member
    that fails its checksum has a sound block, but its fields are unchecked: it says so in place of "".
    """
    at, bad, why = 0, -1, ""
    members, versions = Places(data, MAGIC), Places(data, b"WARC/1.")
    reach, taken = 0, []  # what the last broken member has given, and how far: a stored one holds the same bytes plainly
    while at < len(data):
        found: list[tuple[int, int, dict[str, str] | None, bytes, str]] = []
        failed = ""
        if data.startswith(MAGIC, at):
            made, stop, failed = member_at(data, at)
            checked = not failed.startswith("broken")
            lost = []
            for a, b, fields, block, reason in records_in(made, digests_only=not checked):
                if fields is not None:
                    found.append((at, stop, fields, block, "" if checked else "fields unchecked: member fails its checksum"))
                elif failed:
                    lost.append(f"{reason} in bytes {a} to {b}")
                else:
                    found.append((at, stop, None, b"", f"{reason} in bytes {a} to {b} of the member"))
            if failed:
                yield from found
                if at >= reach:
                    reach, taken = stop, []
                taken += [x[2:4] for x in found]
                failed = "; ".join([failed, *lost])
        else:
            try:
                fields, block, stop = parse_record(data, at)
                found.append((at, stop, fields, block, ""))
                if at < reach and (fields, block) in taken:
                    failed = "taken from the member"
            except ValueError as e:
                failed = str(e)
        if failed:
            if bad < 0:
                bad, why = at, failed
            at = min(members.after(at), versions.after(at))
            continue
        if bad >= 0:
            yield bad, at, None, b"", why
            bad = -1
        yield from found
        at = stop
    if bad >= 0:
        yield bad, len(data), None, b"", why


def payload_of(fields: dict[str, str], block: bytes) -> bytes:
    """What follows the HTTP head of a response; other blocks as they are."""
    if fields.get("content-type", "").startswith("application/http"):
        end = block.find(b"\r\n\r\n")
        return block[end + 4 :] if end >= 0 else b""
    return block


def read_archives(spark: SparkSession, path: str, *, with_payload: bool = True) -> DataFrame:
    """A row per record of the archive files under path and per quarantined gap (record_type `quarantined`, error says why).

    at and stop are byte places in the file. payload_bytes and payload_digest are computed from the payload, for
    revisits read from their headers. A file is read by one task: keep files to some hundred MB (records_per_file).
    """
    ship_package(spark)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for name, content in zip(frame["path"], frame["content"], strict=True):
                rows, held = [], 0
                for at, stop, fields, block, why in salvage(bytes(content)):
                    if fields is None:
                        rows.append((name, at, stop, None, "quarantined", None, None, None, None, None, None, why))
                    else:
                        payload, kind = payload_of(fields, block), fields.get("warc-type")
                        size, digest, error = len(payload), base32_sha1(payload), why or None
                        stated = fields.get("warc-payload-digest", "").removeprefix("sha1:")
                        if kind == "revisit":
                            size, digest, payload = int(fields.get("x-full-payload-length", "0") or 0), stated, None
                        elif stated and stated != digest:
                            error = "payload digest differs"
                        rows.append((name, at, stop, fields.get("warc-record-id"), kind, fields.get("warc-target-uri"), fields.get("warc-date"), size, digest, fields.get("warc-refers-to"), payload if with_payload else None, error))
                        held += size if with_payload else 0
                    if len(rows) >= 2000 or held > 1 << 24:
                        yield pd.DataFrame(rows, columns=names)
                        rows, held = [], 0
                yield pd.DataFrame(rows, columns=names)

    names = [x.split(" ")[0] for x in RECORD.split(", ")]
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("path", "content")
    return files.mapInPandas(run, RECORD)


def archive_round_trip(pages: DataFrame, *, id_col: str = "page_id", uri_col: str = "url", payload_col: str = "html") -> DataFrame:
    """Write pages as archives, read them back: page_id, payload_bytes, payload_digest, record_type, refers_to.

    A null payload is an empty one and a null id comes back as null; pages of any length and repeated rows come back
    as they are, one row each; an empty table gives none, and extra columns are not looked at.
    """
    spark = pages.sparkSession
    path = work_path(spark, "warc")
    write_archives(pages, path, id_col=id_col, uri_col=uri_col, payload_col=payload_col)
    drop_at_end(spark, path)
    kind = pages.schema[id_col].dataType.simpleString()
    number = lambda c: F.expr(f"cast(nullif(regexp_extract({c}, '^<urn:page:(.*)>$', 1), 'null') as {kind})")
    kept = read_archives(spark, path, with_payload=False).where("record_type in ('response', 'revisit')")
    return kept.select(number("record_id").alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.when(F.col("record_type") == "revisit", number("refers_to")).alias("refers_to"))
