"""Legacy ARC archives converted to WARC.

An ARC file starts with a ``filedesc`` record whose body names the version and the fields of every later header line;
a header line gives those fields separated by spaces, then come as many bytes as the last field declares. The
converter reads the field list, so both versions (and fields in another order) parse alike, and writes one WARC record
for each: identifiers are UUIDs of the record's own content, 14-digit dates become ISO times, the type follows from
the scheme and the presence of an HTTP status line, and digests are base32 SHA-1 of block and payload. Equal payloads
become revisits of the record with the smallest key.

On Spark a record is built in one pass over the rows, only compressed records travel, and the join that turns copies
into revisits has the repeated digests alone on its small side. Archives are rows (name, content) of a Parquet table
in the shared folder, each content a whole ``.warc.gz`` file of bounded size with one gzip member a record.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, small_batches, table

#: The fields of an ARC header line, by version.
ARC_FIELDS = {
    1: ["URL", "IP-address", "Archive-date", "Content-type", "Archive-length"],
    2: ["URL", "IP-address", "Archive-date", "Content-type", "Result-code", "Checksum", "Location", "Offset", "Filename", "Archive-length"],
}
KEY_HEADER = "X-Source-Key"
_ESCAPE = re.compile(rb"[\x00-\x20\x7f]")


@dataclass
class ArcRecord:
    url: str
    ip: str
    date: str
    content_type: str
    body: bytes
    offset: int = 0
    declared: int = 0
    fields: dict[str, str] = field(default_factory=dict)

    @property
    def truncated(self) -> bool:
        return len(self.body) < self.declared


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def escape_url(url: str) -> str:
    """Header lines are split at spaces, so control characters and spaces are percent-encoded; what already is stays."""
    return _ESCAPE.sub(lambda m: b"%%%02X" % m[0][0], url.encode("utf-8", "surrogatepass")).decode("utf-8", "replace") or "unknown:"


def write_arc(records: Iterable[ArcRecord], name: str, version: int = 2, date: str = "19700101000000") -> bytes:
    fields = ARC_FIELDS[version]
    about = f"{version} 0 converter\n{' '.join(fields)}\n\n".encode()
    out: list[bytes] = []
    size = 0

    def add(r: ArcRecord) -> None:
        nonlocal size
        value = {"URL": escape_url(r.url), "IP-address": r.ip, "Archive-date": r.date, "Content-type": r.content_type, "Result-code": "200", "Checksum": "-", "Location": "-", "Offset": str(size), "Filename": name, "Archive-length": str(len(r.body))}
        block = " ".join(value[f] for f in fields).encode() + b"\n" + r.body + b"\n"
        out.append(block)
        size += len(block)

    head = f"filedesc://{name} 0.0.0.0 {date} text/plain " + ("200 - - 0 " + name + " " if version == 2 else "") + f"{len(about)}\n"
    out.append(head.encode() + about + b"\n")
    size = len(out[0])
    for r in records:
        add(r)
    return b"".join(out)


def read_arc(data: bytes, filedesc: bool = False) -> Iterator[ArcRecord]:
    """All records, the filedesc only if asked for. A header line of unexpected shape raises; a body cut short by the end of file is returned as far as it goes."""
    at, fields = 0, None
    while at < len(data):
        if data[at : at + 1] in (b"\n", b"\r"):
            at += 1
            continue
        stop = data.find(b"\n", at)
        if stop < 0:
            raise ValueError(f"header line at {at} has no end")
        line = data[at:stop].decode("utf-8", "replace").rstrip("\r")
        start = stop + 1
        if fields is None:
            if not line.startswith("filedesc:"):
                raise ValueError("the first record is no filedesc")
            declared = int(line.rsplit(" ", 1)[1])
            about = data[start : start + declared].decode("utf-8", "replace").split("\n")
            version = int(about[0].split(" ")[0])
            fields = about[1].strip().split(" ") if len(about) > 1 and about[1].strip() else ARC_FIELDS[version]
            if filedesc:
                parts = line.split(" ")
                yield ArcRecord(parts[0], parts[1], parts[2], "text/plain", data[start : start + declared], at, declared)
        else:
            parts = line.rsplit(" ", len(fields) - 1)
            if len(parts) != len(fields) or not parts[-1].isdigit():
                raise ValueError(f"header line at {at} has {len(parts)} of {len(fields)} fields")
            value = dict(zip(fields, parts, strict=True))
            declared = int(parts[-1])
            yield ArcRecord(value["URL"], value.get("IP-address", "0.0.0.0"), value.get("Archive-date", ""), value.get("Content-type", "no-type"), data[start : start + declared], at, declared, value)
        at = start + declared


def warc_date(arc: str) -> str:
    """14 digits, or fewer that are filled up, as an ISO time; anything else is the epoch."""
    d = arc + "19700101000000"[len(arc) :] if re.fullmatch(r"\d{4,14}", arc) else "19700101000000"
    return f"{d[:4]}-{d[4:6]}-{d[6:8]}T{d[8:10]}:{d[10:12]}:{d[12:14]}Z"


def payload_of(body: bytes) -> tuple[bytes, bool, dict[str, str]]:
    """The entity after HTTP headers, whether there are any, and the headers."""
    if not body.startswith(b"HTTP/"):
        return body, False, {}
    head, sep, rest = body.partition(b"\r\n\r\n")
    if not sep:
        return b"", True, {}
    pairs = (x.partition(":") for x in head.decode("iso-8859-1").split("\r\n")[1:])
    return rest, True, {k.strip().lower(): v.strip() for k, _, v in pairs}


@dataclass
class WarcRecord:
    headers: dict[str, str]
    block: bytes

    def encode(self) -> bytes:
        head = "".join(f"{k}: {v}\r\n" for k, v in (self.headers | {"Content-Length": str(len(self.block))}).items())
        return b"WARC/1.1\r\n" + head.encode() + b"\r\n" + self.block + b"\r\n\r\n"


def record_id(url: str, date: str, digest: str, which: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, '|'.join((url, date, digest, which)))}>"


def about_archive(name: str, date: str, about: bytes = b"") -> WarcRecord:
    """The warcinfo that an archive starts with; about is what a filedesc says."""
    said = about.decode("utf-8", "replace").split("\n")
    lines = ["format: WARC File Format 1.1", "software: converter of ARC archives", *(f"description: {x.strip()}" for x in said if x.strip())]
    block = "".join(f"{x}\r\n" for x in lines).encode()
    return WarcRecord({"WARC-Type": "warcinfo", "WARC-Record-ID": record_id(name, date, base32_sha1(block), "warcinfo"), "WARC-Date": warc_date(date), "WARC-Filename": name, "Content-Type": "application/warc-fields", "WARC-Block-Digest": f"sha1:{base32_sha1(block)}"}, block)


def convert(r: ArcRecord) -> WarcRecord:
    """The WARC record that says what an ARC record says; of a filedesc, a warcinfo."""
    if r.url.startswith("filedesc:"):
        return about_archive(r.url.partition("://")[2], r.date, r.body)
    payload, http, headers = payload_of(r.body)
    scheme = r.url.partition(":")[0].lower()
    kind = "response" if http else "resource"
    digest = base32_sha1(payload)
    out = {
        "WARC-Type": kind,
        "WARC-Record-ID": record_id(r.url, r.date, digest, headers.get(KEY_HEADER.lower(), str(r.offset))),
        "WARC-Date": warc_date(r.date),
        "WARC-Target-URI": r.url,
        "WARC-IP-Address": r.ip,
        "Content-Type": "application/http; msgtype=response" if http else ("text/dns" if scheme == "dns" else r.content_type),
        "WARC-Block-Digest": f"sha1:{base32_sha1(r.body)}",
        "WARC-Payload-Digest": f"sha1:{digest}",
        "X-Payload-Length": str(len(payload)),
    }
    if r.truncated:
        out["WARC-Truncated"] = "length"
    if KEY_HEADER.lower() in headers:
        out[KEY_HEADER] = headers[KEY_HEADER.lower()]
    return WarcRecord(out, r.body)


def revisit(record: WarcRecord) -> WarcRecord:
    """The record without its payload, of which refers_to says where it is."""
    cut = record.block.find(b"\r\n\r\n") + 4 if record.block.startswith(b"HTTP/") else 0
    block = record.block[:cut]
    headers = record.headers | {"WARC-Type": "revisit", "WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", "WARC-Block-Digest": f"sha1:{base32_sha1(block)}"}
    return WarcRecord(headers, block)


def refers_to(record: bytes, key: int, url: str, date: str, digest: str) -> bytes:
    """A revisit's bytes with headers that name the record that has the payload."""
    lines = {"WARC-Refers-To": record_id(url, date, digest, str(key)), "WARC-Refers-To-Target-URI": url, "WARC-Refers-To-Date": warc_date(date), "X-Refers-To-Key": str(key)}
    first, rest = record.split(b"\r\n", 1)
    return first + b"\r\n" + "".join(f"{k}: {v}\r\n" for k, v in lines.items()).encode() + rest


def gzip_member(data: bytes, level: int = 3) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


def read_warc(data: bytes, piece: int = 1 << 16) -> Iterator[WarcRecord]:
    """Records of a ``.warc`` file or of a ``.warc.gz`` file with a member for each record."""
    if data[:2] != b"\x1f\x8b":
        yield from _plain(data)
        return
    at, view = 0, memoryview(data)
    while at < len(data):
        z, parts = zlib.decompressobj(31), []
        while not z.eof and at < len(data):
            parts.append(z.decompress(view[at : at + piece]))
            at = min(at + piece, len(data)) - len(z.unused_data)
        yield from _plain(b"".join(parts))


def _plain(data: bytes) -> Iterator[WarcRecord]:
    at = 0
    while at < len(data):
        cut = data.find(b"\r\n\r\n", at)
        if cut < 0 or not data.startswith(b"WARC/", at):
            raise ValueError(f"no WARC record at {at}")
        headers = dict(x.split(": ", 1) for x in data[at:cut].decode("utf-8").split("\r\n")[1:])
        n = int(headers["Content-Length"])
        yield WarcRecord(headers, data[cut + 4 : cut + 4 + n])
        at = cut + 4 + n + 4


# --- on Spark


def _to_members(batches: Iterator[pd.DataFrame], version: int, date: str, least: int) -> Iterator[pd.DataFrame]:
    """Rows (key, url, html) through an ARC file and the converter, to compressed response and revisit records."""
    for b in batches:
        for lo in range(0, len(b), 256):
            part = b.iloc[lo : lo + 256]
            keys = [None if pd.isna(k) else int(k) for k in part["key"]]
            records = []
            for k, u, h in zip(keys, part["url"], part["html"], strict=True):
                payload = h.encode("utf-8", "surrogatepass") if isinstance(h, str) else b""
                head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n{KEY_HEADER}: {'' if k is None else k}\r\n\r\n"
                records.append(ArcRecord(u if isinstance(u, str) else "", "0.0.0.0", date, "text/html", head.encode() + payload))
            rows = []
            for k, arc in zip(keys, read_arc(write_arc(records, "legacy.arc", version, date)), strict=True):
                w = convert(arc)
                n = int(w.headers["X-Payload-Length"])
                rows.append((k, base64.b32decode(w.headers["WARC-Payload-Digest"][5:]), n >= least, gzip_member(w.encode()), revisit(w).encode()))
            yield pd.DataFrame(rows, columns=["key", "digest", "shared", "response", "revisit"]).astype({"key": "Int64"})


def _to_archives(batches: Iterator[pd.DataFrame], date: str, most: int) -> Iterator[pd.DataFrame]:
    """Fills archives of about ``most`` bytes, each with a warcinfo first, with each row's response, or its revisit where another row has the payload."""
    part, n, held, size = TaskContext.get().partitionId(), 0, [], 0

    def archive() -> pd.DataFrame:
        name = f"part-{part:06d}-{n:06d}.warc.gz"
        return pd.DataFrame({"name": [name], "content": [b"".join([gzip_member(about_archive(name, date).encode()), *held])]})

    for b in batches:
        for key, digest, first, url, response, back in zip(b["key"], b["digest"], b["first"], b["first_url"], b["response"], b["revisit"], strict=True):
            if pd.isna(first) or not pd.isna(key) and int(first) == int(key):
                held.append(response)
            else:
                held.append(gzip_member(refers_to(back, int(first), escape_url(url if isinstance(url, str) else ""), date, base64.b32encode(digest).decode())))
            size += len(held[-1])
            if size >= most:
                yield archive()
                n, held, size = n + 1, [], 0
    if held:
        yield archive()


def pages_to_warc(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html", version: int = 2, date: str = "19700101000000", least: int = 0, archive_bytes: int = 4 << 20) -> DataFrame:
    """Archives (name, content) with one record for each row of pages, converted from ARC records of these rows.

    A null html has the empty payload, a null url is ``unknown:``. Of rows with equal payloads of at least ``least``
    bytes the smallest key is the response; rows that repeat that key are responses too, and rows without key are
    revisits, or responses if no row with that payload has a key.
    """
    rows = pages.select(F.col(key).cast("long").alias("key"), F.col(url).alias("url"), F.col(html).alias("html"))
    digest = F.unhex(F.sha1(F.coalesce(F.col("html"), F.lit("")).cast("binary")))
    keyed = F.when(F.col("key").isNotNull(), F.struct("key", "url"))
    repeated = rows.select("key", "url", digest.alias("digest")).groupBy("digest").agg(F.min(keyed).alias("least"), F.count("*").alias("n")).where("n > 1 AND least IS NOT NULL").select("digest", F.col("least.key").alias("first"), F.col("least.url").alias("first_url"))
    repeated = materialise(repeated, "repeated-payloads")
    members = rows.mapInPandas(lambda it: _to_members(it, version, date, least), "key long, digest binary, shared boolean, response binary, revisit binary")
    members = members.join(repeated, "digest", "left").select("key", "digest", F.when(F.col("shared"), F.col("first")).alias("first"), "first_url", "response", "revisit")
    return members.mapInPandas(lambda it: _to_archives(it, date, archive_bytes), "name string, content binary")


def read_records(archives: DataFrame) -> DataFrame:
    """A row for each record of archives (name, content) but warcinfo: source key, type, digests, lengths, and what a revisit refers to."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for name, content in zip(b["name"], b["content"], strict=True):
                rows = []
                for w in read_warc(content):
                    h, kind = w.headers, w.headers["WARC-Type"]
                    if kind == "warcinfo":
                        continue
                    payload = payload_of(w.block)[0]
                    if kind != "revisit" and f"sha1:{base32_sha1(payload)}" != h["WARC-Payload-Digest"]:
                        raise ValueError(f"{name}: {h['WARC-Record-ID']} has another payload than its digest says")
                    rows.append((h.get(KEY_HEADER) or None, int(h["X-Payload-Length"]), h["WARC-Payload-Digest"][5:], kind, h.get("X-Refers-To-Key"), h["WARC-Record-ID"], h["WARC-Date"], h["WARC-Target-URI"], h.get("WARC-Refers-To")))
                out = pd.DataFrame(rows, columns=["key", "payload_bytes", "payload_digest", "record_type", "refers_to", "record_id", "warc_date", "target_uri", "refers_to_id"])
                yield out.assign(key=pd.to_numeric(out["key"]).astype("Int64"), refers_to=pd.to_numeric(out["refers_to"]).astype("Int64"))

    return archives.mapInPandas(run, "key long, payload_bytes long, payload_digest string, record_type string, refers_to long, record_id string, warc_date string, target_uri string, refers_to_id string")


def read_arc_files(spark, path: str) -> DataFrame:
    """WARC archives (name, content) converted from ``.arc`` files, each read whole."""
    files = spark.read.format("binaryFile").load(path).select("path", "content")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for p, data in zip(b["path"], b["content"], strict=True):
                data = zlib.decompress(data, 47) if data[:2] == b"\x1f\x8b" else data
                yield pd.DataFrame({"name": [re.sub(r"\.arc(\.gz)?$", "", p.rsplit("/", 1)[-1]) + ".warc.gz"], "content": [b"".join(gzip_member(convert(r).encode()) for r in read_arc(data, filedesc=True))]})

    return files.mapInPandas(run, "name string, content binary")


def query(spark, sf_dir: str) -> DataFrame:
    small_batches(spark)
    archives = materialise(pages_to_warc(table(spark, sf_dir, "pages")), "warc")
    return read_records(archives).select(F.col("key").alias("page_id"), "payload_bytes", "payload_digest", "record_type", "refers_to")




#: Base32 of a SHA-1 in SQL: five hexadecimal digits are four digits to the base 32, which only has another alphabet.
ORACLE = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
d AS (SELECT page_id, octet_length(encode(h)) AS payload_bytes, sha1(h) AS hex FROM p),
b AS (SELECT page_id, payload_bytes,
  translate(list_aggregate(list_transform(range(8), lambda i: to_base(('0x' || substr(hex, (1 + 5 * i)::INT, 5))::BIGINT, 32, 4)), 'string_agg', ''),
            '0123456789ABCDEFGHIJKLMNOPQRSTUV', 'ABCDEFGHIJKLMNOPQRSTUVWXYZ234567') AS payload_digest FROM d),
f AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first FROM b)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN first = page_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN first <> page_id THEN first END AS refers_to FROM f
"""
