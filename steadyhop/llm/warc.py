"""WARC archives: written with an index, read back by coalesced byte ranges.

Writing: equal payloads are found by their SHA-1; of each group the row with the smallest id becomes a response record, the
others revisit records that refer to it. Every task writes one archive of gzip members, one record each, straight to the shared
folder, and returns an index row per record (file, offset, length, URL, digest). The index is written as a table before anything
reads it. A file name is new for each attempt, so what a lost or repeated task leaves behind is named by no index row.

Reading: index rows are dealt by file and offset, to as many tasks as the records' bytes need, and sorted; ranges that lie close
together are fetched as one block of bounded size, and each record is parsed from its own range.

Defined cases: a null page has an empty payload, null URLs are written empty; rows with null ids never get to be the response of
a group that has an id, refer to its response, and are responses when no row of the group has an id; of rows that repeat the
smallest id of a group one with the least URL (null first) is the response; payloads under ``min_bytes`` are always responses; an
empty table gives an empty index; other columns are neither read nor returned. Folders of any scheme that pyarrow's file systems open will do.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import new_path, stored

INDEX = "file string, offset long, length long, page_id long, url string, digest string, kind string"
#: A block is at most so many bytes, unless one record is longer; ranges closer than the gap share a block.
BLOCK_BYTES, GAP_BYTES = 8 << 20, 64 << 10
#: Bytes of archives that one task reads, about.
TASK_BYTES = 16 << 20
DATE = "2000-01-01T00:00:00Z"


def _base32(hex_digest: str) -> str:
    return base64.b32encode(bytes.fromhex(hex_digest)).decode()


def _urn(page_id: int | None, unique: str) -> str:
    return f"<urn:page:{'none' if page_id is None else page_id}:{unique}>"


def record(kind: str, page_id: int | None, url: str, digest: str, payload: bytes, refers_to: int | None, size: int) -> bytes:
    """One WARC/1.1 record. A revisit's block has the HTTP head alone, which still names the payload's length."""
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    block = head + (payload if kind == "response" else b"")
    fields = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {_urn(page_id, digest)}", f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {''.join(url.split())}", f"WARC-Payload-Digest: sha1:{digest}",
    ]
    if kind == "revisit":
        fields += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {_urn(refers_to, digest)}"]
    fields += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(fields).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse(raw: bytes) -> dict:
    """Fields, HTTP head and payload of one record; raises ValueError where lengths disagree."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    fields = dict(x.split(": ", 1) for x in (y if ": " in y else y.replace(":", ": ", 1) for y in lines[1:]))
    block = rest[: int(fields["Content-Length"])]
    if lines[0] != "WARC/1.1" or rest[len(block) :] != b"\r\n\r\n":
        raise ValueError(f"broken record {fields.get('WARC-Record-ID')}")
    http, _, payload = block.partition(b"\r\n\r\n")
    return {"fields": fields, "http": dict(x.split(": ", 1) for x in http.decode().split("\r\n")[1:]), "payload": payload}


def _page(urn: str) -> int | None:
    found = urn.split(":")[2]
    return None if found == "none" else int(found)


def _store(folder: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(folder)


def _writer(folder: str):
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = _store(folder)
        out, name, offset = None, f"part-{uuid.uuid4().hex}.warc.gz", 0
        try:
            for batch in batches:
                rows = []
                for r in batch.to_pylist():
                    if out is None:
                        store.create_dir(root, recursive=True)
                        out = store.open_output_stream(f"{root}/{name}", compression=None)  # members are compressed one by one
                    payload = (r["html"] or "").encode()
                    digest = _base32(r["sha"])
                    kind = "revisit" if r["revisits"] else "response"
                    member = gzip.compress(record(kind, r["page_id"], r["url"] or "", digest, payload, r["first_id"], len(payload)), 6, mtime=0)
                    out.write(member)
                    rows.append((name, offset, len(member), r["page_id"], r["url"], digest, kind))
                    offset += len(member)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, t) for c, t in zip(zip(*rows) if rows else [[]] * 7, [pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string()], strict=True)],
                    ["file", "offset", "length", "page_id", "url", "digest", "kind"],
                )
        finally:
            if out is not None:
                out.close()

    return write


def write_archives(pages: DataFrame, folder: str | None = None, key: str = "page_id", url: str = "url", payload: str = "html", min_bytes: int = 0) -> tuple[str, DataFrame]:
    """Write all pages; returns the folder and the stored index.

    Only ids, URLs and digests are grouped; a hot payload is thus a hot digest of a narrow table that is summed before it is dealt, and
    the pages meet the groups that have several rows in one join, whose large partitions Spark splits.
    """
    spark = pages.sparkSession
    folder = folder or new_path(spark, "warc")
    body = F.coalesce(F.col(f"`{payload}`").cast("string"), F.lit(""))
    named = pages.select(F.col(f"`{key}`").cast("long").alias("page_id"), F.col(f"`{url}`").cast("string").alias("url"), body.alias("html"), F.sha1(body.cast("binary")).alias("sha"))
    # the response of a group: the least of (id, URL), nulls of ids last; how many rows are alike in these
    alike = named.where(F.octet_length("html") >= min_bytes).groupBy("sha", "page_id", "url").agg(F.count("*").alias("n"))
    least = F.min(F.struct(F.col("page_id").isNull().alias("last"), "page_id", "url", "n")).alias("w")
    groups = alike.groupBy("sha").agg(least, F.sum("n").alias("n")).where("n > 1 and w.page_id is not null")
    groups = stored(groups.select(F.col("sha").alias("g"), F.col("w.page_id").alias("first_id"), F.col("w.url").alias("first_url"), F.col("w.n").alias("ties")), "warc-groups")
    big = F.octet_length("html") >= min_bytes
    marked = named.join(groups, (F.col("sha") == F.col("g")) & big, "left")
    own = F.coalesce((F.col("page_id") == F.col("first_id")) & F.col("url").eqNullSafe(F.col("first_url")), F.lit(False))
    marked = marked.withColumn("revisits", F.col("first_id").isNotNull() & ~own)
    if not groups.where("ties > 1").isEmpty():
        # rows that are alike in all that is written: one of them is the response, the rest revisit it
        tied = marked.where(F.col("first_id").isNotNull() & own & (F.col("ties") > 1)).dropDuplicates(["sha"])
        again = tied.withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), F.col("ties")))).withColumn("revisits", F.col("k") > 1).drop("k")
        marked = marked.where(F.col("first_id").isNull() | ~own | (F.col("ties") == 1)).unionByName(again)
    index = marked.select("page_id", "url", "html", "sha", "first_id", "revisits").mapInArrow(_writer(folder), INDEX)
    return folder, stored(index, "warc-index")


def blocks(rows: list[tuple[int, int]], block: int = BLOCK_BYTES, gap: int = GAP_BYTES) -> list[tuple[int, int, int]]:
    """(offset, length) sorted by offset -> (start, end, number of ranges) of the blocks to fetch."""
    out: list[list[int]] = []
    for offset, length in rows:
        end = offset + length
        if out and offset - out[-1][1] <= gap and max(end, out[-1][1]) - out[-1][0] <= block:
            out[-1][1] = max(end, out[-1][1])
            out[-1][2] += 1
        else:
            out.append([offset, end, 1])
    return [tuple(x) for x in out]


def _reader(folder: str, payloads: bool):
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = _store(folder)
        name, source = None, None
        for batch in batches:
            rows = list(zip(*(batch.column(c).to_pylist() for c in ("file", "offset", "length")), strict=True))
            at = 0
            while at < len(rows):
                if rows[at][0] != name:
                    if source is not None:
                        source.close()
                    name = rows[at][0]
                    source = store.open_input_file(f"{root}/{name}")
                stop = at
                while stop < len(rows) and rows[stop][0] == name:
                    stop += 1
                for start, end, n in blocks([r[1:] for r in rows[at:stop]]):
                    data = source.read_at(end - start, start)
                    found = []
                    for _, offset, length in rows[at : at + n]:
                        x = parse(gzip.decompress(data[offset - start : offset - start + length]))
                        f, whole = x["fields"], x["fields"]["WARC-Type"] == "response"
                        digest = f["WARC-Payload-Digest"].removeprefix("sha1:")
                        size = len(x["payload"]) if whole else int(x["http"]["Content-Length"])
                        if whole:
                            digest = base64.b32encode(hashlib.sha1(x["payload"]).digest()).decode()
                            if digest != f["WARC-Payload-Digest"].removeprefix("sha1:"):
                                raise ValueError(f"digest of {f['WARC-Record-ID']} does not hold")
                        refers = _page(f["WARC-Refers-To"]) if not whole else None
                        found.append((_page(f["WARC-Record-ID"]), f["WARC-Target-URI"], size, digest, f["WARC-Type"], refers, x["payload"].decode() if payloads and whole else None))
                    at += n
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(c, t) for c, t in zip(zip(*found), [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string()], strict=True)],
                        ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "payload"],
                    )
        if source is not None:
            source.close()

    return read


def read_records(folder: str, index: DataFrame, payloads: bool = True) -> DataFrame:
    """The records that the index rows name; filter the index first to read a few. A revisit's payload is null: its response has it."""
    total = index.agg(F.sum("length")).first()[0] or 0
    tasks = max(-(-total // TASK_BYTES), min(index.sparkSession.sparkContext.defaultParallelism, -(-total >> 20)), 1)
    dealt = index.select("file", "offset", "length").repartitionByRange(tasks, "file", "offset").sortWithinPartitions("file", "offset")
    return dealt.mapInArrow(_reader(folder, payloads), "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload string")


#: The records of all pages; the digest's 160 bits, five to a letter.
SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h, sha1(coalesce(html, '')) AS s FROM pages),
g AS (SELECT s, min(page_id) AS first, (SELECT string_agg(substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + 16 * substr(b, 5 * i + 1, 1)::INT + 8 * substr(b, 5 * i + 2, 1)::INT
    + 4 * substr(b, 5 * i + 3, 1)::INT + 2 * substr(b, 5 * i + 4, 1)::INT + substr(b, 5 * i + 5, 1)::INT, 1), '' ORDER BY i) FROM range(32) t(i)) AS digest
  FROM (SELECT *, unhex(s)::BIT::VARCHAR AS b FROM p) q GROUP BY s, b)
SELECT p.page_id, strlen(p.h)::BIGINT AS payload_bytes, g.digest AS payload_digest, CASE WHEN p.page_id = g.first THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN p.page_id <> g.first THEN g.first END AS refers_to
FROM p JOIN g ON p.s = g.s
"""
