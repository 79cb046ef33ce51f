"""WARC archives: writing with segmented and revisit records, and reassembly on reading.

Long records are written as segments: the first names its number, ``continuation`` records
name the record they continue, and the last one the total length.  Reading groups segments
by the origin's identifier, orders them by number, verifies number and total length, and
decodes the chunked transfer framing of the HTTP message inside.

Archives are rows (name, content) as Spark's ``binaryFile`` source gives them, so files in any
store are read the same way.  Defined cases: a null payload is empty; equal payloads have
one response, whose page has the largest id; a record whose segments are incomplete or whose
digest differs is returned with ``intact`` false; repeated rows give a record each.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator

import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyset.shared import stage

SEGMENT_BYTES, CHUNK_BYTES, ARCHIVE_BYTES = 16_384, 4_096, 2_000_000
CRLF = b"\r\n"


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def to_chunks(body: bytes, size: int = CHUNK_BYTES) -> bytes:
    """Chunked transfer framing of a body."""
    return b"".join(b"%x\r\n%b\r\n" % (len(p), p) for p in (body[i : i + size] for i in range(0, len(body), size))) + b"0\r\n\r\n"


def from_chunks(data: bytes) -> bytes:
    """The body in chunked framing; chunk extensions and trailers are skipped, a cut-off end is an error."""
    out, at = [], 0
    while True:
        end = data.index(CRLF, at)
        n = int(data[at:end].split(b";")[0], 16)
        if not n:
            return b"".join(out)
        if data[end + 2 + n : end + 4 + n] != CRLF:
            raise ValueError("chunk is cut off")
        out.append(data[end + 2 : end + 2 + n])
        at = end + 4 + n


def record(kind: str, rid: str, fields: dict[str, object], block: bytes) -> bytes:
    head = {"WARC-Type": kind, "WARC-Record-ID": rid, "WARC-Date": "2024-01-01T00:00:00Z", **fields, "Content-Length": len(block)}
    return b"WARC/1.1\r\n" + b"".join(f"{k}: {v}\r\n".encode() for k, v in head.items()) + CRLF + block + CRLF + CRLF


def records_of(page: int | None, serial: str, url: str, payload: bytes, keeper: int | None, digest: str) -> Iterator[bytes]:
    """The record of a page: a revisit, or a response in as many segments as it needs."""
    rid = f"<urn:keyset:page:{page}#{serial}>"
    common = {"WARC-Target-URI": re.sub(r"[\r\n]", "", url or "about:blank"), "WARC-Payload-Digest": f"sha1:{digest}"}
    if page != keeper:
        block = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
        yield record("revisit", rid, {**common, "WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", "WARC-Refers-To": f"<urn:keyset:page:{keeper}>", "Content-Type": "application/http;msgtype=response"}, block)
        return
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n" + to_chunks(payload)
    http = {"Content-Type": "application/http;msgtype=response"}
    if len(block) <= SEGMENT_BYTES:
        yield record("response", rid, {**common, **http}, block)
        return
    parts = [block[i : i + SEGMENT_BYTES] for i in range(0, len(block), SEGMENT_BYTES)]
    yield record("response", rid, {**common, **http, "WARC-Segment-Number": 1}, parts[0])
    for n, part in enumerate(parts[1:], 2):
        end = {"WARC-Segment-Total-Length": len(block)} if n == len(parts) else {}
        yield record("continuation", f"{rid[:-1]}/{n}>", {"WARC-Target-URI": common["WARC-Target-URI"], "WARC-Segment-Origin-ID": rid, "WARC-Segment-Number": n, **end}, part)


def parse(content: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """(fields with lower-case names, block) of each whole record."""
    at = 0
    while (at := content.find(b"WARC/", at)) >= 0:
        end = content.find(b"\r\n\r\n", at)
        if end < 0:
            return
        lines = content[at:end].decode("utf-8", "replace").split("\r\n")[1:]
        fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines)}
        n = int(fields.get("content-length", 0))
        if end + 4 + n > len(content):
            return
        yield fields, content[end + 4 : end + 4 + n]
        at = end + 4 + n


def archives(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html") -> DataFrame:
    """(name, content): archives with a record for every row.

    Only digests are aggregated; the join on the digest is an ordinary one, whose frequent
    keys Spark may split, as the keeper's side has one row for each digest.
    """
    base = pages.select(F.col(id_col).cast("long").alias("page"), F.col(url_col).cast("string").alias("url"), F.coalesce(F.col(payload_col).cast("string"), F.lit("")).cast("binary").alias("payload"))
    base = base.withColumn("code", F.sha1("payload"))
    keepers = base.groupBy("code").agg(F.max("page").alias("keeper"), F.count(F.lit(1)).alias("copies"))
    total = pages.count()
    # payloads that a thousandth of all pages have are 1,000 at most: their keepers are broadcast, so no task gets all copies of one
    hot = F.broadcast(keepers.where(F.col("copies") * 1000 > total).select("code", F.col("keeper").alias("hot_keeper"), F.lit(True).alias("hot")))
    marked = base.join(hot, "code", "left")
    rare = marked.where("hot is null").drop("hot_keeper").join(keepers.select("code", "keeper"), "code")
    paired = rare.select("page", "url", "payload", "code", "keeper").unionByName(marked.where("hot").select("page", "url", "payload", "code", F.col("hot_keeper").alias("keeper")))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        task, serial, part, held, size = TaskContext.get().partitionId(), 0, 0, [], 0
        for f in frames:
            for page, url, payload, code, keeper in zip(f["page"], f["url"], f["payload"], f["code"], f["keeper"], strict=True):
                serial += 1
                page, keeper = (None if pd.isna(x) else int(x) for x in (page, keeper))
                for rec in records_of(page, f"{task}-{serial}", url, bytes(payload), keeper, base64.b32encode(bytes.fromhex(code)).decode()):
                    held.append(rec)
                    size += len(rec)
                    if size >= ARCHIVE_BYTES:
                        yield pd.DataFrame({"name": [f"part-{task:06d}-{part:06d}.warc"], "content": [b"".join(held)]})
                        part, held, size = part + 1, [], 0
        if held:
            yield pd.DataFrame({"name": [f"part-{task:06d}-{part:06d}.warc"], "content": [b"".join(held)]})

    return paired.mapInPandas(run, "name string, content binary")


OUT = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, intact boolean"


def page_of(rid: str) -> int | None:
    m = re.search(r":page:(\d+)", rid or "")
    return int(m[1]) if m else None


def described(fields: dict[str, str], block: bytes, whole: bool) -> tuple:
    """A row of OUT for an unsegmented or reassembled record."""
    head, _, body = block.partition(b"\r\n\r\n")
    http = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in head.decode("latin-1").split("\r\n")[1:])}
    claimed = fields.get("warc-payload-digest", "").removeprefix("sha1:")
    kind = fields.get("warc-type", "")
    page, url = page_of(fields.get("warc-record-id", "")), fields.get("warc-target-uri")
    if kind == "revisit":
        return page, url, int(http.get("content-length", 0)), claimed, kind, page_of(fields.get("warc-refers-to", "")), whole
    try:
        payload = from_chunks(body) if "chunked" in http.get("transfer-encoding", "").lower() else body
    except ValueError:
        payload, whole = b"", False
    digest = base32_sha1(payload)
    return page, url, len(payload), digest, kind, None, whole and claimed in ("", digest)


def _frame(rows: list[tuple]) -> pd.DataFrame:
    out = pd.DataFrame(rows, columns=[x.split()[0] for x in OUT.split(", ")])
    return out.astype({"page_id": "Int64", "refers_to": "Int64"})


def read(files: DataFrame, content_col: str = "content") -> DataFrame:
    """One row for each response or revisit in the archives; continuation records are put back."""

    def whole(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for content in f[content_col]:
                yield _frame([described(fields, block, True) for fields, block in parse(bytes(content)) if "warc-segment-number" not in fields and fields.get("warc-type") in ("response", "revisit", "resource")])

    def segments(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for content in f[content_col]:
                rows = []
                for fields, block in parse(bytes(content)):
                    if n := fields.get("warc-segment-number"):
                        rows.append((fields.get("warc-segment-origin-id") or fields["warc-record-id"], int(n), int(fields.get("warc-segment-total-length", -1)), block,
                                     fields.get("warc-target-uri"), fields.get("warc-payload-digest"), fields.get("warc-type")))
                yield pd.DataFrame(rows, columns=["origin", "number", "total", "block", "url", "digest", "kind"])

    def joined(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            rows = []
            for origin, total, parts in zip(f["origin"], f["total"], f["parts"], strict=True):
                numbers = [p["number"] for p in parts]
                block = b"".join(bytes(p["block"]) for p in parts)
                first = parts[0]
                fields = {"warc-record-id": origin, "warc-target-uri": first["url"], "warc-payload-digest": first["digest"] or "", "warc-type": "response" if first["kind"] == "continuation" else first["kind"]}
                rows.append(described(fields, block, numbers == list(range(1, len(numbers) + 1)) and total == len(block)))
            yield _frame(rows)

    split = files.select(content_col).mapInPandas(segments, "origin string, number int, total long, block binary, url string, digest string, kind string")
    grouped = split.groupBy("origin").agg(F.max("total").alias("total"), F.array_sort(F.collect_list(F.struct("number", "block", "url", "digest", "kind"))).alias("parts"))
    return files.select(content_col).mapInPandas(whole, OUT).unionByName(grouped.mapInPandas(joined, OUT))


def round_trip(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html") -> DataFrame:
    """Archives written to the shared folder and read back."""
    return read(stage(archives(pages, id_col, url_col, payload_col), "warc"))
