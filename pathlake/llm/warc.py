"""WARC records packaged in ZIP archives: write, then range-read without extraction.

An archive holds two stored (uncompressed) members: a WARC file of gzip members, one for each record,
and an index with the offset and length of each. The reader takes the tail of the file, follows the
end-of-central-directory record (ZIP64 where its fields are full), parses the central directory, finds
the stored members' data and then reads ranges of records. Ranges, not archives, are dealt to tasks.
Archives are read and written through the file system that their URI names; they live in the shared
folder, so any executor can read what another wrote.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import json
import struct
import uuid
import zipfile
from collections.abc import Iterator
from urllib.parse import quote

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathlake.llm.common import fresh_path, materialise

# fixed values of the formats
END, END64, LOCATOR64, ENTRY, LOCAL = b"PK\x05\x06", b"PK\x06\x06", b"PK\x06\x07", b"PK\x01\x02", b"PK\x03\x04"
FULL16, FULL32 = 0xFFFF, 0xFFFFFFFF
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATA_NAME, INDEX_NAME = "archive/data.warc.gz", "indexes/index.cdxj"
URN = "urn:pathlake:page:"


def plan_records(pages: DataFrame, min_bytes: int = 1000) -> DataFrame:
    """page_id, url, html (null: empty) and record_type, refers_to of each page.

    Of pages with equal payloads of at least min_bytes, that with the largest page_id is the response
    and the others revisit it; a null page_id is never the largest. Rows that repeat the largest
    page_id are all responses. Other columns are ignored, an empty table gives no rows.
    """
    body = F.coalesce("html", F.lit(""))
    rows = pages.select("page_id", "url", body.alias("html"))
    digest = F.when(F.octet_length("html") >= min_bytes, F.unhex(F.sha2("html", 256)))
    rows = rows.withColumn("_digest", digest)
    groups = rows.where("_digest is not null").groupBy("_digest").agg(F.max("page_id").alias("_keep"), F.count(F.lit(1)).alias("_n")).where("_n > 1")
    groups = materialise(groups, "payload-groups")  # else the join would take over the grouping's deal, which can't be split for a hot payload
    # small payloads join on a key of their own, so they don't meet in one task
    rows = rows.withColumn("_key", F.coalesce("_digest", F.encode(F.xxhash64("page_id", "url").cast("string"), "UTF-8")))
    out = rows.join(groups.withColumnRenamed("_digest", "_key"), "_key", "left")
    again = F.col("_n").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("_keep"))
    return out.select("page_id", "url", "html", F.when(again, "revisit").otherwise("response").alias("record_type"), F.when(again, F.col("_keep")).alias("refers_to"))


def _urn(page_id: int | None) -> str:
    return f"<{URN}{'' if page_id is None else page_id}>"


def _record(page_id: int | None, url: str | None, html: str, kind: str, refers_to: int | None, date: str) -> tuple[bytes, str]:
    """(gzip member of one WARC record, its payload digest)."""
    payload = html.encode("utf-8", "surrogatepass")
    digest = "sha1:" + base64.b32encode(hashlib.sha1(payload).digest()).decode()
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http + (payload if kind == "response" else b"")
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {_urn(page_id)}", f"WARC-Date: {date}", f"WARC-Payload-Digest: {digest}"]
    if url is not None:
        lines.append(f"WARC-Target-URI: {quote(url, safe=':/?#[]@!$&()*+,;=%~-._')}")
    if kind == "revisit":
        lines += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: {_urn(refers_to)}"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", "", ""]
    return gzip.compress("\r\n".join(lines).encode() + block + b"\r\n\r\n", 6, mtime=0), digest


def write_archives(records: DataFrame, folder: str, archive_bytes: int = 256 << 20, date: str = "1970-01-01T00:00:00Z") -> DataFrame:
    """Writes the rows of plan_records() as archives and returns (path, records, bytes) of each.

    Every attempt of a task writes files with names of its own, and only those of the attempt that
    succeeded are named in the result, which is stored before it is returned.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = fs.FileSystem.from_uri(folder)
        store.create_dir(base, recursive=True)

        def rows() -> Iterator[tuple]:
            for batch in batches:
                for start in range(0, batch.num_rows, 256):
                    yield from zip(*(c.to_pylist() for c in batch.slice(start, 256).columns), strict=True)

        source, more = rows(), next
        row = more(source, None)
        while row is not None:
            name, index, at = f"{uuid.uuid4().hex}.wacz", [], 0
            with store.open_output_stream(f"{base}/{name}") as raw, zipfile.ZipFile(raw, "w", zipfile.ZIP_STORED) as archive:
                with archive.open(DATA_NAME, "w", force_zip64=True) as data:
                    while row is not None and (not index or at < archive_bytes):
                        packed, digest = _record(*row, date)
                        data.write(packed)
                        index.append(json.dumps({"offset": at, "length": len(packed), "digest": digest, "url": row[1]}))
                        at += len(packed)
                        row = more(source, None)
                archive.writestr(INDEX_NAME, "\n".join(index) + "\n")
            yield pa.RecordBatch.from_arrays([pa.array([f"{folder}/{name}"]), pa.array([len(index)], pa.int64()), pa.array([at], pa.int64())], names=["path", "records", "bytes"])

    return materialise(records.select("page_id", "url", "html", "record_type", "refers_to").mapInArrow(run, "path string, records long, bytes long"), "archives")


def directory(read_at, size: int) -> dict[str, tuple[int, int, int, int]]:
    """Members of a ZIP archive: name -> (local header offset, stored size, size, method). read_at(offset, length) gives bytes."""
    tail_at = max(0, size - 65_557)
    tail = read_at(tail_at, size - tail_at)
    end = tail.rfind(END)
    if end < 0:
        raise ValueError("no end of central directory")
    count, length, start = struct.unpack_from("<HLL", tail, end + 10)
    if FULL16 == count or FULL32 in (length, start):
        locator = tail_at + end - 20
        found = read_at(locator, 20) if locator >= 0 else b""
        if found[:4] != LOCATOR64:
            raise ValueError("no ZIP64 locator")
        record = read_at(struct.unpack_from("<Q", found, 8)[0], 56)
        if record[:4] != END64:
            raise ValueError("no ZIP64 end of central directory")
        count, length, start = struct.unpack_from("<QQQ", record, 32)
    raw, at, members = read_at(start, length), 0, {}
    for _ in range(count):
        if raw[at : at + 4] != ENTRY:
            raise ValueError("broken central directory")
        flags, method = struct.unpack_from("<HH", raw, at + 8)
        packed, plain, n_name, n_extra, n_comment = struct.unpack_from("<LLHHH", raw, at + 20)
        offset = struct.unpack_from("<L", raw, at + 42)[0]
        name = raw[at + 46 : at + 46 + n_name].decode("utf-8" if flags & 0x800 else "cp437")
        extra, wide = raw[at + 46 + n_name : at + 46 + n_name + n_extra], b""
        while len(extra) >= 4:
            tag, n = struct.unpack_from("<HH", extra)
            wide = extra[4 : 4 + n] if tag == 1 else wide
            extra = extra[4 + n :]
        fields = []
        for value in (plain, packed, offset):  # only fields that are full have a wide value, in this order
            if value == FULL32:
                value, wide = struct.unpack_from("<Q", wide)[0], wide[8:]
            fields.append(value)
        members[name] = (fields[2], fields[1], fields[0], method)
        at += 46 + n_name + n_extra + n_comment
    return members


def data_range(read_at, member: tuple[int, int, int, int]) -> tuple[int, int]:
    """(offset, length) of a stored member's data in the archive."""
    offset, packed, plain, method = member
    if method or packed != plain:
        raise ValueError("member isn't stored")
    head = read_at(offset, 30)
    if head[:4] != LOCAL:
        raise ValueError("no local header")
    n_name, n_extra = struct.unpack_from("<HH", head, 26)
    return offset + 30 + n_name + n_extra, packed


def locate_records(archives: DataFrame, range_bytes: int = 8 << 20) -> DataFrame:
    """(path, start, lengths): runs of neighbouring records, each about range_bytes long, from the archives' indexes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path in batch.column(0).to_pylist():
                store, name = fs.FileSystem.from_uri(path)
                with store.open_input_file(name) as f:
                    read_at = lambda at, n, f=f: f.read_at(n, at)
                    members = directory(read_at, f.size())
                    data, _ = data_range(read_at, members[DATA_NAME])
                    at, n = data_range(read_at, members[INDEX_NAME])
                    starts, lengths, held = [], [], range_bytes
                    for line in read_at(at, n).splitlines():
                        x = json.loads(line)
                        if held >= range_bytes:
                            starts.append(data + x["offset"])
                            lengths.append([])
                            held = 0
                        lengths[-1].append(x["length"])
                        held += x["length"]
                yield pa.RecordBatch.from_arrays([pa.array([path] * len(starts), pa.string()), pa.array(starts, pa.int64()), pa.array(lengths, pa.list_(pa.int64()))], names=["path", "start", "lengths"])

    return archives.select("path").mapInArrow(run, "path string, start long, lengths array<long>")


def _headers(block: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = block.partition(b"\r\n\r\n")
    pairs = (line.split(b":", 1) for line in head.split(b"\r\n")[1:])
    return {k.decode().lower(): v.strip().decode() for k, v in pairs}, rest


def _page(urn: str | None) -> int | None:
    digits = (urn or "").strip("<>").removeprefix(URN)
    return int(digits) if digits else None


def parse_record(packed: bytes) -> dict:
    """One gzip member -> its page_id, url, record_type, refers_to, payload_bytes, payload_digest and payload (None for a revisit).

    A revisit's length and digest come from its headers; a response's are taken from the payload, and
    a digest that doesn't fit the header's raises ValueError.
    """
    warc, rest = _headers(gzip.decompress(packed))
    http, payload = _headers(rest[: int(warc["content-length"])])
    stated = base64.b32decode(warc["warc-payload-digest"].removeprefix("sha1:")).hex()
    out = {"page_id": _page(warc["warc-record-id"]), "url": warc.get("warc-target-uri"), "record_type": warc["warc-type"], "refers_to": _page(warc.get("warc-refers-to"))}
    if out["record_type"] == "revisit":
        return out | {"payload_bytes": int(http["content-length"]), "payload_digest": stated, "payload": None}
    if hashlib.sha1(payload).hexdigest() != stated:
        raise ValueError(f"payload of {warc['warc-record-id']} doesn't fit its digest")
    return out | {"payload_bytes": len(payload), "payload_digest": stated, "payload": payload}


def read_archives(archives: DataFrame, payloads: bool = True, partitions: int | None = None) -> DataFrame:
    """One row for each record of the archives (path column), with its payload unless payloads is False. No archives: no rows."""
    schema = "page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string" + ", payload binary" * payloads
    spark = archives.sparkSession
    ranges = materialise(locate_records(archives), "ranges").repartition(partitions or int(spark.conf.get("spark.sql.shuffle.partitions")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.strip().split()[0] for x in schema.split(",")]
        kinds = {"page_id": pa.int64(), "refers_to": pa.int64(), "payload_bytes": pa.int64(), "payload": pa.binary()}
        for batch in batches:
            for path, start, lengths in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                store, name = fs.FileSystem.from_uri(path)
                with store.open_input_file(name) as f:
                    raw, at, rows = f.read_at(sum(lengths), start), 0, []
                for n in lengths:
                    rows.append(parse_record(raw[at : at + n]))
                    at += n
                    if len(rows) == 256 or at == len(raw):
                        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kinds.get(k, pa.string())) for k in names], names=names)
                        rows = []

    return ranges.mapInArrow(run, schema)


def round_trip(pages: DataFrame, folder: str | None = None) -> DataFrame:
    """Writes all pages as archives in a folder of the shared store and reads every record back.

    Null html is an empty payload, null urls and page_ids stay null; other columns are ignored; an
    empty table writes no archive and gives no rows.
    """
    folder = folder or fresh_path(pages.sparkSession, "wacz")
    return read_archives(write_archives(plan_records(pages), folder), payloads=False)
