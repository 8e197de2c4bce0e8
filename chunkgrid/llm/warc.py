"""WARC archives as a Spark data source, for reading and writing.

Writing: each task writes one archive of gzip members, one for each record, and notes each member's
length in its header. The files of a finished job stand in a manifest of its own; what lost tasks have
left is never read. Appending adds a manifest, overwriting adds one that replaces all before. Reading: file partitions are planned from the manifest, or a listing, by size; headers
are inflated first, predicates on record type and header fields are applied to them, and members
that are not wanted are passed over by their length without inflating their payload.
"""

from __future__ import annotations

import base64
import hashlib
import json
import struct
import uuid
import zlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, EqualTo, In, InputPartition, IsNotNull, WriterCommitMessage

from chunkgrid.llm.store import cut, fresh_path, fs_of

#: Fixed values of the format and of the contract.
VERSION = b"WARC/1.1"
FIELDS = {"record_id": "WARC-Record-ID", "type": "WARC-Type", "uri": "WARC-Target-URI", "date": "WARC-Date", "refers_to": "WARC-Refers-To", "digest": "WARC-Payload-Digest"}
PAYLOAD_LENGTH = "X-Payload-Length"
HTTP_HEAD = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
SCHEMA = "record_id string, type string, uri string, date string, refers_to string, digest string, payload_bytes bigint, headers map<string,string>, payload binary"
MANIFESTS = "_manifests"
#: So many digests that occur more than once are broadcast, at some 100 bytes each; more are joined by shuffle.
BROADCAST_DIGESTS = 200_000
SPLIT_BYTES = 64 << 20
HEAD_STEP = 4096


def _fs(path: str):
    from pyarrow import fs

    if "://" in path or path.startswith("file:"):
        if path.startswith("file:/") and not path.startswith("file://"):
            path = "file://" + path[5:]
        if path.startswith(("s3a://", "s3n://")):
            path = "s3://" + path[6:]
        return fs.FileSystem.from_uri(path)
    return fs.LocalFileSystem(), path


def qualified(spark: SparkSession, path: str) -> str:
    """The path with its scheme; without one it is of the cluster's default file system."""
    system, p = fs_of(spark, path)
    return system.makeQualified(p).toString()


def _manifests(fs, base: str) -> dict[str, dict]:
    """The manifests in force, by name."""
    from pyarrow import fs as pfs

    found = {}
    for info in fs.get_file_info(pfs.FileSelector(f"{base}/{MANIFESTS}", allow_not_found=True)):
        if info.path.endswith(".json"):
            with fs.open_input_stream(info.path) as f:
                found[info.base_name] = json.loads(f.read())
    gone = {name for m in found.values() for name in m["replaces"]}
    return {name: m for name, m in found.items() if name not in gone}


def member(data: bytes, level: int = 6) -> bytes:
    """A gzip member whose header holds its compressed and plain length (extra field ``sl``)."""
    squeeze = zlib.compressobj(level, zlib.DEFLATED, -15)
    body = squeeze.compress(data) + squeeze.flush()
    extra = b"sl" + struct.pack("<HII", 8, len(body), len(data)) if max(len(body), len(data)) < 1 << 32 else b""
    head = b"\x1f\x8b\x08\x04\0\0\0\0\0\xff" + struct.pack("<H", len(extra)) + extra
    return head + body + struct.pack("<II", zlib.crc32(data), len(data) & 0xFFFFFFFF)


def record(row: dict) -> bytes:
    payload = row.get("payload")
    block = HTTP_HEAD + (bytes(payload) if payload is not None else b"")
    lines = [VERSION]
    for name, field in FIELDS.items():
        if row.get(name) is not None:
            value = "".join(c if c > " " and c != "\x7f" else "%%%02X" % ord(c) for c in str(row[name]))
            lines.append(f"{field}: {value}".encode())
    if row.get("payload_bytes") is not None:
        lines.append(f"{PAYLOAD_LENGTH}: {row['payload_bytes']}".encode())
    lines.append(b"Content-Type: application/http; msgtype=response")
    lines.append(b"Content-Length: %d" % len(block))
    return b"\r\n".join(lines) + b"\r\n\r\n" + block + b"\r\n\r\n"


@dataclass
class Written(WriterCommitMessage):
    name: str
    size: int


class Writer(DataSourceWriter):
    def __init__(self, path: str, overwrite: bool):
        self.path, self.overwrite = path, overwrite

    def write(self, rows):
        fs, base = _fs(self.path)
        fs.create_dir(base, recursive=True)
        name, size = f"{uuid.uuid4().hex}.warc.gz", 0
        with fs.open_output_stream(f"{base}/{name}", compression=None) as out:
            for row in rows:
                out.write(part := member(record(row.asDict())))
                size += len(part)
        return Written(name, size)

    def commit(self, messages):
        """One manifest comes into force at once; files that it replaces go after that."""
        fs, base = _fs(self.path)
        fs.create_dir(f"{base}/{MANIFESTS}", recursive=True)
        old = _manifests(fs, base) if self.overwrite else {}
        with fs.open_output_stream(f"{base}/{MANIFESTS}/{uuid.uuid4().hex}.json") as out:
            out.write(json.dumps({"files": [[m.name, m.size] for m in messages if m is not None], "replaces": sorted(old)}).encode())
        for manifest in old.values():
            for name, _ in manifest["files"]:
                fs.delete_file(f"{base}/{name}")

    def abort(self, messages):
        fs, base = _fs(self.path)
        for m in messages:
            if m is not None:
                fs.delete_file(f"{base}/{m.name}")


@dataclass
class Files(InputPartition):
    names: list


class Reader(DataSourceReader):
    def __init__(self, path: str, columns: list[str], split: int):
        self.path, self.columns, self.split, self.wanted = path, columns, split, []

    def pushFilters(self, filters):
        for f in filters:
            name = ".".join(f.attribute) if isinstance(f, (EqualTo, In, IsNotNull)) else None
            if name in FIELDS:
                self.wanted.append((name, {f.value} if isinstance(f, EqualTo) else set(f.value) if isinstance(f, In) else None))
            else:
                yield f

    def partitions(self):
        from pyarrow import fs as pfs

        fs, base = _fs(self.path)
        if kept := _manifests(fs, base):
            found = [(f"{base}/{n}", s) for m in kept.values() for n, s in m["files"]]
        elif (info := fs.get_file_info(base)).type == pfs.FileType.File:
            found = [(base, info.size)]
        else:
            found = [(x.path, x.size) for x in fs.get_file_info(pfs.FileSelector(base, recursive=True)) if x.is_file and x.path.endswith((".warc", ".warc.gz"))]
        out, have = [], 0
        for name, size in sorted(found, key=lambda x: (-x[1], x[0])):
            if not out or have + size > self.split:
                out.append(Files([]))
                have = 0
            out[-1].names.append(name)
            have += size
        return out or [Files([])]

    def _fits(self, head: dict) -> bool:
        return all(value in values if values is not None else value is not None for name, values in self.wanted for value in [head.get(FIELDS[name].lower())])

    def read(self, partition):
        fs, _ = _fs(self.path)
        for name in partition.names:
            with fs.open_input_file(name) as f:
                yield from self._gz(f) if name.endswith(".gz") else self._plain(f)

    def _plain(self, f):
        size, at = f.size(), 0
        while at < size:
            f.seek(at)
            head = b""
            while b"\r\n\r\n" not in head and (more := f.read(HEAD_STEP)):
                head += more
            head, rest = _head(head)
            start = at + rest
            length = int(head["content-length"])
            if self._fits(head):
                block = None
                if "payload" in self.columns:
                    f.seek(start)
                    block = f.read(length)
                yield self._row(head, block)
            at = start + length + 4

    def _gz(self, f):
        size, at = f.size(), 0
        while at < size:
            f.seek(at)
            front = f.read(24)
            known = len(front) == 24 and front[3] == 4 and front[10:16] == b"\x0c\0sl\x08\0"
            if known:
                packed = struct.unpack("<I", front[16:20])[0]
                inflate, text, left = zlib.decompressobj(-15), b"", packed
            else:
                f.seek(at)
                inflate, text, left = zlib.decompressobj(31), b"", size - at
            while b"\r\n\r\n" not in text and left and not inflate.eof:
                part = f.read(min(left, HEAD_STEP))
                left -= len(part)
                text += inflate.decompress(part)
            head, rest = _head(text)
            fits = self._fits(head)
            if not known or fits and "payload" in self.columns:
                parts = [text]
                while left and not inflate.eof:
                    part = f.read(min(left, 1 << 20))
                    left -= len(part)
                    parts.append(inflate.decompress(part))
                text = b"".join(parts)
            if fits:
                yield self._row(head, text[rest : rest + int(head["content-length"])] if "payload" in self.columns else None)
            at = at + 24 + packed + 8 if known else size - left - len(inflate.unused_data)

    def _row(self, head: dict, block: bytes | None):
        payload = None
        if block is not None and head.get("warc-type") == "response":
            payload = block.partition(b"\r\n\r\n")[2]
            digest = head.get("warc-payload-digest", "")
            if digest.startswith("sha1:") and digest[5:] != base64.b32encode(hashlib.sha1(payload).digest()).decode():
                raise ValueError(f"the payload of {head.get('warc-record-id')} doesn't have its digest")
        special = {"headers": head, "payload": payload, "payload_bytes": int(head[PAYLOAD_LENGTH.lower()]) if PAYLOAD_LENGTH.lower() in head else None}
        return tuple(special[c] if c in special else head.get(FIELDS[c].lower()) for c in self.columns)


def _head(text: bytes) -> tuple[dict, int]:
    """Header fields in lower case, and where the block begins."""
    end = text.index(b"\r\n\r\n")
    lines = text[:end].decode("utf-8", "replace").split("\r\n")
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}, end + 4


class WarcSource(DataSource):
    """``format("warc")``; option path. A schema that leaves columns out keeps their parts from being read."""

    @classmethod
    def name(cls):
        return "warc"

    def schema(self):
        return SCHEMA

    def reader(self, schema):
        return Reader(self.options["path"], schema.fieldNames(), int(self.options.get("split", SPLIT_BYTES)))

    def writer(self, schema, overwrite):
        return Writer(self.options["path"], overwrite)


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(WarcSource)


def base32_of_hex(digest: Column) -> Column:
    """Base32 of 20 bytes given as 40 hexadecimal digits."""
    quarters = [F.conv(F.substring(digest, 1 + 10 * i, 10), 16, 10).cast("bigint") for i in range(4)]
    return F.concat(*[F.substring(F.lit(BASE32), F.shiftright(q, 35 - 5 * j).bitwiseAND(31).cast("int") + 1, F.lit(1)) for q in quarters for j in range(8)])


def records(pages: DataFrame, min_bytes: int = 0, date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """WARC records of pages (page_id, url, html; other columns are not read).

    Of equal payloads of at least min_bytes bytes, the page with the smallest page_id is a response
    and the others are revisits of it; rows that repeat that page_id are responses too, and a null
    page_id is greater than all. A null html is empty, a null url leaves the target out. Pages are read
    twice, so that payloads aren't shuffled as long as the digests that repeat can be broadcast.
    """
    keyed = pages.select("page_id", "url", F.coalesce("html", F.lit("")).cast("binary").alias("payload"))
    keyed = keyed.withColumns({"digest": F.unhex(F.sha1("payload")), "payload_bytes": F.octet_length("payload").cast("bigint")})
    firsts = keyed.where(F.col("payload_bytes") >= min_bytes).groupBy("digest", "payload_bytes").agg(F.min("page_id").alias("first"), F.count("*").alias("n"))
    firsts = cut(firsts.where("n > 1").select("digest", "payload_bytes", "first"), narrow=True)
    if firsts.count() <= BROADCAST_DIGESTS:
        firsts = F.broadcast(firsts)
    both = keyed.join(firsts, ["digest", "payload_bytes"], "left")
    again = F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))
    name = lambda c: F.concat(F.lit("<urn:page:"), F.coalesce(F.col(c).cast("string"), F.lit("null")), F.lit(">"))
    return both.select(
        name("page_id").alias("record_id"), F.when(again, "revisit").otherwise("response").alias("type"), F.col("url").alias("uri"), F.lit(date).alias("date"),
        F.when(again, name("first")).alias("refers_to"), F.concat(F.lit("sha1:"), base32_of_hex(F.hex("digest"))).alias("digest"), "payload_bytes", F.when(~again, F.col("payload")).alias("payload"),
    )


def write(pages: DataFrame, path: str, min_bytes: int = 0, mode: str = "append") -> None:
    """mode: append, or overwrite."""
    register(pages.sparkSession)
    records(pages, min_bytes).write.format("warc").mode(mode).save(qualified(pages.sparkSession, path))


def read(spark: SparkSession, path: str, columns: list[str] | None = None) -> DataFrame:
    """The records of the archives under path; only what ``columns`` name is parsed."""
    register(spark)
    kinds = dict(c.split(" ", 1) for c in SCHEMA.split(", "))
    return spark.read.format("warc").schema(", ".join(f"{c} {kinds[c]}" for c in columns or kinds)).load(qualified(spark, path))


def page_of(c: Column) -> Column:
    return F.nullif(F.regexp_extract(c, "^<urn:page:(-?[0-9]+)>$", 1), F.lit("")).cast("bigint")


def query(spark, sf_dir: str) -> DataFrame:
    """Responses are read whole, which checks their digests; of revisits the headers alone."""
    path = fresh_path(spark, "warc")
    write(spark.read.parquet(f"{sf_dir}/pages.parquet"), path)
    head = ["record_id", "type", "refers_to", "digest", "payload_bytes"]
    whole = read(spark, path, [*head, "payload"]).where("type = 'response'").withColumn("payload_bytes", F.octet_length("payload").cast("bigint"))
    found = whole.drop("payload").unionByName(read(spark, path, head).where("type = 'revisit'"))
    return found.select(
        page_of(F.col("record_id")).alias("page_id"), "payload_bytes", F.substring("digest", 6, 32).alias("payload_digest"),
        F.col("type").alias("record_type"), page_of(F.col("refers_to")).alias("refers_to"),
    )


#: DuckDB has no base32: the digest's hexadecimal form is turned by bits.
SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS payload, sha1(coalesce(html, '')) AS hx FROM pages),
b AS (SELECT *, string_agg_bits AS bits FROM (SELECT *, (SELECT string_agg(lpad(bin(('0x' || substr(hx, i, 1))::INT), 4, '0'), '' ORDER BY i) FROM range(1, 41) t(i)) AS string_agg_bits FROM p)),
d AS (SELECT page_id, payload, (SELECT string_agg(substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + (substr(bits, 1 + 5 * j, 1)::INT * 16 + substr(bits, 2 + 5 * j, 1)::INT * 8 + substr(bits, 3 + 5 * j, 1)::INT * 4 + substr(bits, 4 + 5 * j, 1)::INT * 2 + substr(bits, 5 + 5 * j, 1)::INT), 1), '' ORDER BY j) FROM range(0, 32) t(j)) AS digest FROM b),
f AS (SELECT *, min(page_id) OVER (PARTITION BY payload) AS first FROM d)
SELECT page_id, strlen(payload)::BIGINT AS payload_bytes, digest AS payload_digest,
  CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> first THEN first END AS refers_to
FROM f
"""
