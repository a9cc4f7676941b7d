"""Legacy ARC archives: writing, parsing, and conversion to WARC with synthesised record fields.

The first record of an ARC file names its version: version 1 lines hold URL, address, date, type and length, version 2 lines also result
code, checksum, location, offset and file name. Bodies are taken by declared length, never by searching for a mark. Conversion keeps the
stored block and gives each record what WARC asks for: a name-based UUID of URL, date, digest and key (the same at each run), the date
in ISO form, a type (``response`` for HTTP, ``warcinfo`` for the file's own record, else ``resource``, and ``revisit`` for repeated
payloads) and base32 SHA-1 digests of block and payload.

Archives are written and read through Spark's own text and binary file sources, so any store that Spark reaches will do. Each record is
a gzip member of its own. The text writer puts a zero byte after each value; that byte is the member's last, the high byte of its length,
so it is left off the value (a record of 16 MiB or more is followed by an empty member, whose last byte is zero too).

Which payloads repeat is found on (key, digest) pairs; payloads are shuffled by key only if the list of revisits is too long to broadcast, so
a payload that a third of all records share is never gathered in one task. A file is read whole by one task and parsed as a stream; it has
``FILE_RECORDS`` records at most, as Spark's binary source reads no file of 2 GiB or more.

Defined results. A null payload is empty. Of equal payloads of at least ``least`` bytes the record with the largest key is the
response. Records without key are never revisits of others. A repeated key with the same payload is a response each time. Spaces, line
breaks and other control characters in a URL are percent-encoded; URLs may have any length. A file's own record is the first one, told by
its place: a page whose URL looks like it is a page. A damaged record (wrong length, bad header) raises ``ValueError`` with the file's name. Other columns are ignored.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crossfreq.llm.common import cut, shared_folder, small

#: Field lists of the two versions. Fixed values of the format.
FIELDS = {
    "1": ("URL", "IP-address", "Archive-date", "Content-type", "Archive-length"),
    "2": ("URL", "IP-address", "Archive-date", "Content-type", "Result-code", "Checksum", "Location", "Offset", "Filename", "Archive-length"),
}
KEY = "X-Record-Key"
EMPTY_MEMBER = gzip.compress(b"", 1, mtime=0)
BATCH_BYTES = 16 << 20
#: Records of an archive file, besides its own.
FILE_RECORDS = 4096
CONTROL = re.compile("[\\x00-\\x20\\x7f]")


def sha1(data: bytes) -> str:
    """Bare upper-case base32 SHA-1."""
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def member(data: bytes) -> bytes:
    """A gzip member without its last byte, which is zero and comes from the text writer."""
    packed = gzip.compress(data, 1, mtime=0)
    return (packed if packed[-1] == 0 else packed + EMPTY_MEMBER)[:-1]


def members(data: bytes) -> Iterator[bytes]:
    """Contents of the gzip members of a file, one at a time."""
    view, at = memoryview(data), 0
    while at < len(data):
        one, parts = zlib.decompressobj(31), []
        while not one.eof and at < len(data):
            chunk = view[at : at + (1 << 20)]
            parts.append(one.decompress(chunk))
            at += len(chunk) - len(one.unused_data)
            if one.eof:
                break
        if not one.eof:
            raise ValueError("a gzip member has no end")
        if whole := b"".join(parts):
            yield whole


def write_members(rows: DataFrame, path: str) -> None:
    """Write the column ``value`` (members as ``member`` gives them) as archive files of ``FILE_RECORDS`` members and one more."""
    rows.select(F.col("value").cast("string").alias("value")).write.option("lineSep", "\0").option("maxRecordsPerFile", FILE_RECORDS + 1).text(path)


def bare_url(url: str) -> str:
    """A URL that fits a header line."""
    return CONTROL.sub(lambda m: f"%{ord(m[0]):02X}", url) or "-"


def http_block(payload: bytes, key: object = None, mime: str = "text/html; charset=utf-8") -> bytes:
    own = f"{KEY}: {key}\r\n" if key is not None else ""
    return f"HTTP/1.1 200 OK\r\nContent-Type: {mime}\r\n{own}Content-Length: {len(payload)}\r\n\r\n".encode() + payload


def arc_record(version: str, url: str, block: bytes, ip: str = "0.0.0.0", date: str = "20240101000000", mime: str = "text/html") -> bytes:
    """A record's header line and body."""
    middle = f" 200 {sha1(block)} - 0 -" if version == "2" else ""
    return f"{bare_url(url)} {ip} {date} {mime}{middle} {len(block)}\n".encode() + block + b"\n"


def arc_start(version: str, name: str, date: str = "20240101000000") -> bytes:
    """The record that opens a file and names its version."""
    body = f"{version} 0 converter\n{' '.join(FIELDS[version])}\n".encode()
    return arc_record(version, f"filedesc://{name}", body, date=date, mime="text/plain")


def write_arc(records: DataFrame, path: str, key: str, url: str, payload: str) -> None:
    """Write ARC files from a table; files take versions 1 and 2 in turn."""

    def build(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        version, n = str(part % 2 + 1), 0
        for pdf in it:
            out = []
            for k, u, p in zip(pdf["k"], pdf["u"], pdf["p"], strict=True):
                if n % FILE_RECORDS == 0:  # the writer starts a file here
                    out.append(member(arc_start(version, f"part-{part}-{n // FILE_RECORDS}.arc")))
                out.append(member(arc_record(version, u, http_block(p.encode("utf-8", "surrogatepass"), None if pd.isna(k) else k))))
                n += 1
            yield pd.DataFrame({"value": out})
        if not n:
            yield pd.DataFrame({"value": [member(arc_start(version, f"part-{part}-0.arc"))]})

    text = lambda c: F.coalesce(F.col(c).cast("string"), F.lit(""))
    write_members(records.select(F.col(key).cast("string").alias("k"), text(url).alias("u"), text(payload).alias("p")).mapInPandas(build, "value binary"), path)


def parse_arc(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """Header fields and body of each record of an ARC file, plain or gzipped by record; the first record is the file's own."""
    stream: Iterator[bytes] = members(data) if data[:2] == b"\x1f\x8b" else iter([data])
    fields, own = FIELDS["1"], True
    for chunk in stream:
        at = 0
        while at < len(chunk):
            if chunk[at : at + 1] in (b"\n", b"\r"):
                at += 1
                continue
            end = chunk.find(b"\n", at)
            if end < 0:
                raise ValueError("a record's header line has no end")
            line, names = chunk[at:end].decode("utf-8", "replace").rstrip("\r"), fields
            if own:  # its line fits its own version, told by the number of fields
                if not line.startswith("filedesc:"):
                    raise ValueError(f"a file starts with a record that isn't its own: {line[:100]!r}")
                names = FIELDS["2"] if line.count(" ") == len(FIELDS["2"]) - 1 else FIELDS["1"]
            parts = line.rsplit(" ", len(names) - 1)
            if len(parts) != len(names) or not parts[-1].isdigit():
                raise ValueError(f"bad header line: {line[:100]!r}")
            head, at = dict(zip(names, parts, strict=True)), end + 1
            body = chunk[at : at + int(parts[-1])]
            if len(body) != int(parts[-1]):
                raise ValueError(f"a body is shorter than declared: {line[:100]!r}")
            at += len(body)
            if own:
                version = body[:1].decode("latin-1")
                if version not in FIELDS:
                    raise ValueError(f"unknown ARC version {version!r}")
                fields, own = FIELDS[version], False
            yield head, body


def split_http(block: bytes) -> tuple[bytes, bytes, dict[str, str]]:
    """Header part, payload and fields (lower-case names) of an HTTP message; a block that isn't one is payload."""
    if not block.startswith(b"HTTP/"):
        return b"", block, {}
    end = block.find(b"\r\n\r\n")
    head = block if end < 0 else block[: end + 4]
    fields = dict((a.strip().lower(), b.strip()) for a, _, b in (x.partition(":") for x in head.decode("latin-1").split("\r\n")[1:]) if b)
    return head, block[len(head) :], fields


def warc_type(block: bytes, own: bool = False) -> str:
    """``warcinfo`` for a file's own record, else by the block."""
    return "warcinfo" if own else "response" if block.startswith(b"HTTP/") else "resource"


def iso_date(date: str) -> str:
    """An ARC date of 14 digits (12 in old files) as WARC writes it."""
    d = date.ljust(14, "0")
    return f"{d[:4]}-{d[4:6]}-{d[6:8]}T{d[8:10]}:{d[10:12]}:{d[12:14]}Z"


def record_id(url: str, date: str, digest: str, key: object) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{url} {date} {digest} {key}')}>"


def warc_record(kind: str, url: str, date: str, ip: str, block: bytes, digest: str, key: object, size: int, refers: tuple | None = None) -> bytes:
    """A WARC record; ``refers``: key, URL and ARC date of the response that a revisit points to."""
    head = {"WARC-Type": kind, "WARC-Record-ID": record_id(url, date, digest, key), "WARC-Date": iso_date(date), "WARC-Target-URI": url, "WARC-IP-Address": ip, "WARC-Payload-Digest": f"sha1:{digest}", "WARC-Block-Digest": f"sha1:{sha1(block)}", "X-Payload-Bytes": str(size)}
    if kind == "revisit":
        k, u, d = refers
        head |= {"WARC-Profile": "http://netpreserve.org/warc/1.0/revisit/identical-payload-digest", "WARC-Refers-To": record_id(u, d, digest, k), "WARC-Refers-To-Target-URI": u, "WARC-Refers-To-Date": iso_date(d), "X-Refers-To-Key": str(k)}
    head |= {"Content-Type": "application/http; msgtype=response" if kind in ("response", "revisit") else "text/plain", "Content-Length": str(len(block))}
    return b"WARC/1.0\r\n" + "".join(f"{a}: {b}\r\n" for a, b in head.items()).encode() + b"\r\n" + block + b"\r\n\r\n"


def parse_warc(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """Header fields (lower-case names) and block of each record of a WARC file, plain or gzipped by record."""
    stream: Iterator[bytes] = members(data) if data[:2] == b"\x1f\x8b" else iter([data])
    for chunk in stream:
        at = 0
        while at < len(chunk):
            end = chunk.find(b"\r\n\r\n", at)
            if end < 0 or not chunk.startswith(b"WARC/", at):
                raise ValueError("bad WARC header")
            head = dict((a.strip().lower(), b.strip()) for a, _, b in (x.partition(":") for x in chunk[at:end].decode().split("\r\n")[1:]))
            size = int(head["content-length"])
            block = chunk[end + 4 : end + 4 + size]
            if len(block) != size or chunk[end + 4 + size : end + 8 + size] != b"\r\n\r\n":
                raise ValueError("a WARC block isn't as long as declared")
            at = end + 8 + size
            yield head, block


def _each(frames: Iterator[pd.DataFrame], rows, columns: list[str]) -> Iterator[pd.DataFrame]:
    """Apply ``rows(content)`` to each file and give out frames of bounded bytes."""
    for pdf in frames:
        for path, content in zip(pdf["path"], pdf["content"], strict=True):
            held, size = [], 0
            try:
                for row in rows(content):
                    held.append(row)
                    size += sum(len(v) for v in row if isinstance(v, bytes)) + 200
                    if size > BATCH_BYTES:
                        yield pd.DataFrame(held, columns=columns)
                        held, size = [], 0
            except ValueError as e:
                raise ValueError(f"{path}: {e}") from e
            if held:
                yield pd.DataFrame(held, columns=columns)


def files(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.format("binaryFile").load(path).select("path", "content")


def read_arc(spark: SparkSession, path: str, bodies: bool = True) -> DataFrame:
    """``key, url, ip, date, kind, digest, size`` and, with ``bodies``, ``block``; one row per record but the files' own."""
    names = ["key", "url", "ip", "date", "kind", "digest", "size", *["block"] * bodies]

    def rows(content: bytes) -> Iterator[tuple]:
        for at, (head, block) in enumerate(parse_arc(content)):
            if (kind := warc_type(block, at == 0)) == "warcinfo":
                continue
            _, payload, fields = split_http(block)
            key = fields.get(KEY.lower())
            yield (key, head["URL"], head["IP-address"], head["Archive-date"], kind, sha1(payload), len(payload), *[block] * bodies)

    schema = "key string, url string, ip string, date string, kind string, digest string, size long" + ", block binary" * bodies
    return files(spark, path).mapInPandas(lambda it: _each(it, rows, names), schema)


def revisits(spark: SparkSession, path: str, least: int = 0) -> DataFrame:
    """``key, digest, r_key, r_url, r_date`` of records whose payload a record of larger key holds as well."""
    seen = cut(read_arc(spark, path, bodies=False).where(F.col("key").isNotNull() & (F.col("kind") == "response")).select(F.col("key").cast("long").alias("key"), "url", "date", "digest", "size"))
    best = seen.where(F.col("size") >= least).groupBy("digest", "size").agg(F.max(F.struct("key", "url", "date")).alias("r"), F.count("*").alias("n")).where("n > 1")
    best = cut(best)  # the join then reads plain exchanges, whose hot digests adaptive execution can split
    return seen.join(best, ["digest", "size"]).where("key < r.key").select("key", "digest", F.col("r.key").alias("r_key"), F.col("r.url").alias("r_url"), F.col("r.date").alias("r_date")).distinct()


def convert(spark: SparkSession, arc: str, warc: str, least: int = 0) -> None:
    """Convert the ARC files under ``arc`` to WARC files under ``warc``."""

    def build(it: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in it:
            out = []
            for r in pdf.itertuples(index=False):
                again = not pd.isna(r.r_key)
                block = split_http(r.block)[0] if again else r.block
                out.append(member(warc_record("revisit" if again else r.kind, r.url, r.date, r.ip, block, r.digest, r.key, r.size, (r.r_key, r.r_url, r.r_date) if again else None)))
            yield pd.DataFrame({"value": out})

    again = cut(revisits(spark, arc, least).select(F.col("key").cast("string").alias("key"), "digest", F.col("r_key").cast("string").alias("r_key"), "r_url", "r_date"))
    write_members(read_arc(spark, arc).join(small(again, ("r_url",)), ["key", "digest"], "left").mapInPandas(build, "value binary"), warc)


def read_warc(spark: SparkSession, path: str) -> DataFrame:
    """``key, url, date, record_id, record_type, payload_bytes, payload_digest, refers_to, digest_ok`` of each record."""
    names = ["key", "url", "date", "record_id", "record_type", "payload_bytes", "payload_digest", "refers_to", "digest_ok"]

    def rows(content: bytes) -> Iterator[tuple]:
        for head, block in parse_warc(content):
            _, payload, fields = split_http(block)
            kind, digest = head["warc-type"], head["warc-payload-digest"].removeprefix("sha1:")
            whole = kind != "revisit"
            key, refers = fields.get(KEY.lower()), head.get("x-refers-to-key")
            ok = f"sha1:{sha1(block)}" == head["warc-block-digest"] and (not whole or sha1(payload) == digest)
            yield (key, head["warc-target-uri"], head["warc-date"], head["warc-record-id"], kind, len(payload) if whole else int(head["x-payload-bytes"]), digest, refers, ok)

    schema = "key string, url string, date string, record_id string, record_type string, payload_bytes long, payload_digest string, refers_to string, digest_ok boolean"
    return files(spark, path).mapInPandas(lambda it: _each(it, rows, names), schema)


def round_trip(pages: DataFrame, key: str = "page_id", url: str = "url", payload: str = "html", least: int = 0) -> DataFrame:
    """Write ``pages`` as ARC files, convert them to WARC, read these back: one row per page."""
    spark = pages.sparkSession
    base = f"{shared_folder(spark)}/archives-{uuid.uuid4().hex}"
    write_arc(pages, f"{base}/arc", key, url, payload)
    convert(spark, f"{base}/arc", f"{base}/warc", least)
    return read_warc(spark, f"{base}/warc").select(F.col("key").cast("long").alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.col("refers_to").cast("long").alias("refers_to"), "record_id", "digest_ok")
