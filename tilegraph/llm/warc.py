"""WARC archives: write one record for each page, read them back, reassemble segments.

Archives are plain WARC/1.1 files, compressed with gzip, that Spark's own text writer and reader
move, so any file system that Spark knows can hold them. The writer frames every payload with
chunked transfer coding and begins a new chunk inside each byte sequence that looks like the
start of a record; a reader can therefore split a file at version lines without having parsed
what comes before. Blocks longer than `segment_bytes` are split into a first record and
continuation records, which the reader groups by origin id, orders by segment number and checks
against the total length before it removes the chunked framing. A group holds one payload, so
its size is that of one input row.

Payloads that occur more than once: the smallest page id keeps the payload, others become
revisit records. Only digests that do repeat are joined back, broadcast if few. A null page id
sorts after all others; if it repeats a payload, it revisits the smallest id. Repeated rows (same
id, same payload) get the same record type, and every row is returned. Null html: empty
payload. Null url: no target URI. Empty table: an empty archive and result.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import arrow_batches, delete, materialise, new_path

CRLF = b"\r\n"
VERSION = b"WARC/1.1"
#: Where the reader splits: no part of it begins it anew, so no match is lost between two buffers.
START = VERSION + CRLF
SEGMENT_BYTES = 16_384
CHUNK_BYTES = 8_192
MANY_BYTES = 4 << 20
FIELDS = "page_id long, url string, record_type string, refers_to long, origin string, segment int, total_bytes long, payload_bytes long, payload_digest string, block binary"


def digest_of(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def chunked(payload: bytes, size: int = CHUNK_BYTES) -> bytes:
    """Chunked transfer framing; a chunk ends inside each "WARC/1.1" of the payload."""
    cuts, at = list(range(0, len(payload), size)), payload.find(VERSION)
    while at >= 0:
        cuts.append(at + 4)
        at = payload.find(VERSION, at + 4)
    cuts = sorted({*cuts, len(payload)})
    out = bytearray()
    for a, b in zip(cuts, cuts[1:]):
        out += b"%x\r\n" % (b - a) + payload[a:b] + CRLF
    return bytes(out + b"0\r\n\r\n")


def dechunked(framed: bytes) -> bytes:
    """Removes chunked framing (chunk extensions and trailers are passed over)."""
    out, at = bytearray(), 0
    while True:
        end = framed.index(CRLF, at)
        size = int(framed[at:end].split(b";")[0], 16)
        if not size:
            return bytes(out)
        at = end + 2
        if framed[at + size : at + size + 2] != CRLF:
            raise ValueError("a chunk does not end where its size says")
        out += framed[at : at + size]
        at += size + 2


def record(fields: list[tuple[str, object]], block: bytes) -> bytes:
    head = "".join(f"{k}: {v}\r\n" for k, v in [*fields, ("Content-Length", len(block))] if v is not None)
    return b"WARC/1.1\r\n" + head.encode() + CRLF + block


def record_id(page: int | None, digest: str) -> str:
    x = hashlib.sha1(f"{page} {digest}".encode()).hexdigest()
    return f"<urn:uuid:{x[:8]}-{x[8:12]}-5{x[13:16]}-a{x[17:20]}-{x[20:32]}>"


def records_of(page: int | None, url: str | None, payload: bytes, keeper: int | None, repeats: bool, segment_bytes: int) -> Iterator[bytes]:
    """The records of one page. keeper: the page that holds the payload, where it repeats."""
    digest = digest_of(payload)
    origin = record_id(page, digest)
    uri = None if url is None else "".join(url.split()).replace("WARC/", "WARC%2F")
    same = [("WARC-Date", "1970-01-01T00:00:00Z"), ("X-Page-Id", page), ("WARC-Payload-Digest", f"sha1:{digest}"), ("X-Payload-Length", len(payload))]
    if repeats and page != keeper:
        block = b"HTTP/1.1 200 OK\r\nContent-Length: %d\r\n\r\n" % len(payload)
        yield record([("WARC-Type", "revisit"), ("WARC-Record-ID", origin), ("WARC-Target-URI", uri), *same, ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"), ("WARC-Refers-To", record_id(keeper, digest)), ("X-Refers-To-Page-Id", keeper), ("Content-Type", "application/http;msgtype=response")], block)
        return
    block = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nTransfer-Encoding: chunked\r\n\r\n" + chunked(payload)
    if len(block) <= segment_bytes:
        yield record([("WARC-Type", "response"), ("WARC-Record-ID", origin), ("WARC-Target-URI", uri), *same, ("Content-Type", "application/http;msgtype=response")], block)
        return
    parts = [block[at : at + segment_bytes] for at in range(0, len(block), segment_bytes)]
    for k, part in enumerate(parts, 1):
        own = [("WARC-Type", "response"), ("WARC-Record-ID", origin)] if k == 1 else [("WARC-Type", "continuation"), ("WARC-Record-ID", record_id(page, f"{digest}.{k}")), ("WARC-Segment-Origin-ID", origin)]
        more = [("WARC-Segment-Total-Length", len(block))] if k == len(parts) else []
        yield record([*own, ("WARC-Segment-Number", k), ("WARC-Target-URI", uri), *same, *more, ("Content-Type", "application/http;msgtype=response")], part)


def duplicates(pages: DataFrame, least_bytes: int) -> DataFrame:
    """Digests of payloads that more than one row has, with the smallest page id."""
    payload = F.encode(F.coalesce("html", F.lit("")), "UTF-8")
    ids = pages.select(F.unhex(F.sha1(payload)).alias("_sha1"), F.col("page_id").cast("long").alias("page_id"), F.octet_length(payload).alias("_bytes"))
    found = ids.filter(F.col("_bytes") >= least_bytes).groupBy("_sha1").agg(F.count(F.lit(1)).alias("_n"), F.min("page_id").alias("_keeper"))
    return found.filter("_n > 1").select("_sha1", "_keeper")


def write_archives(pages: DataFrame, path: str, segment_bytes: int = SEGMENT_BYTES, revisit_least_bytes: int = 0, broadcast_rows: int = 200_000) -> None:
    """Writes the rows (page_id, url, html) as WARC files under path."""
    arrow_batches(pages.sparkSession)
    twice = materialise(duplicates(pages, revisit_least_bytes), "digests")
    few = twice.count() <= broadcast_rows
    payload = F.encode(F.coalesce("html", F.lit("")), "UTF-8")
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), payload.alias("payload"), F.unhex(F.sha1(payload)).alias("_sha1"))
    rows = rows.join(F.broadcast(twice) if few else twice, "_sha1", "left")

    def make(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        whole = lambda x: None if pd.isna(x) else int(x)
        for batch in batches:
            out, held = [], 0
            for page, url, data, keeper, repeats in zip(batch["page_id"], batch["url"], batch["payload"], batch["_keeper"], batch["repeats"]):
                for r in records_of(whole(page), url, data, whole(keeper), repeats, segment_bytes):
                    out.append(r)
                    held += len(r)
                    if held > MANY_BYTES:
                        yield pd.DataFrame({"record": out})
                        out, held = [], 0
            if out:
                yield pd.DataFrame({"record": out})

    records = rows.select("page_id", "url", "payload", "_keeper", F.col("_keeper").isNotNull().alias("repeats")).mapInPandas(make, "record binary")
    records.select(F.col("record").cast("string").alias("value")).write.option("lineSep", "\r\n\r\n").option("compression", "gzip").text(path)
    delete(pages.sparkSession, twice._scratch_path)


def parse(raw: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = {}
    for line in head.split(CRLF):
        k, colon, v = line.partition(b":")
        if colon:
            fields[k.decode().lower()] = v.strip().decode("utf-8", "replace")
    return fields, rest[: int(fields["content-length"])]


def http_payload(block: bytes) -> bytes:
    head, _, body = block.partition(b"\r\n\r\n")
    return dechunked(body) if b"transfer-encoding: chunked" in head.lower() else body


def read_segments(spark, path: str) -> DataFrame:
    """One row for each record; whole responses carry counts, segments carry their block."""
    arrow_batches(spark)
    raw = spark.read.option("lineSep", START.decode()).text(path).select(F.col("value").cast("binary").alias("raw"))

    def take(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for data in batch["raw"]:
                if not data.strip():
                    continue
                f, block = parse(data)
                kind, segment = f["warc-type"], int(f.get("warc-segment-number", 0))
                page, refers = f.get("x-page-id"), f.get("x-refers-to-page-id")
                row = [page and int(page), f.get("warc-target-uri"), kind, refers and int(refers), f.get("warc-segment-origin-id") or f["warc-record-id"], segment, int(f.get("warc-segment-total-length", 0))]
                if kind == "revisit":
                    row += [int(f["x-payload-length"]), f["warc-payload-digest"].removeprefix("sha1:"), None]
                elif segment:
                    row += [None, f["warc-payload-digest"].removeprefix("sha1:"), block]
                else:
                    payload = http_payload(block)
                    digest = digest_of(payload)
                    if digest != f["warc-payload-digest"].removeprefix("sha1:"):
                        raise ValueError("a payload differs from its digest")
                    row += [len(payload), digest, None]
                out.append(row)
            frame = pd.DataFrame(out, columns=[x.split()[0] for x in FIELDS.split(", ")], dtype=object)
            yield frame

    return raw.mapInPandas(take, FIELDS)


def read_archives(spark, path: str, payloads: bool = False) -> DataFrame:
    """Pages of the archives: page_id, url, payload_bytes, payload_digest, record_type, refers_to.

    Records that are whole pass on; segments are grouped by origin. A missing segment, a length
    other than the total or a wrong digest raises an error. payloads: adds the decoded payload of
    segmented responses (column payload).
    """
    found = materialise(read_segments(spark, path), "records")
    told = ["page_id", "url", "record_type", "refers_to", "payload_bytes", "payload_digest"]
    passed = found.filter("segment = 0").select(*told, *([F.lit(None).cast("binary").alias("payload")] if payloads else []))
    grouped = found.filter("segment > 0").groupBy("origin").agg(
        F.sort_array(F.collect_set(F.struct("segment", "total_bytes", "block"))).alias("parts"),
        F.sum((F.col("segment") == 1).cast("long")).alias("copies"),
        *(F.min_by(c, "segment").alias(c) for c in told),
    )

    def join(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            sizes, digests, held = [], [], []
            for parts, digest in zip(batch["parts"], batch["payload_digest"]):
                block = b"".join(p["block"] for p in parts)
                if [p["segment"] for p in parts] != [*range(1, len(parts) + 1)] or len(block) != parts[-1]["total_bytes"]:
                    raise ValueError("segments are missing or have another length than the total")
                payload = http_payload(block)
                if digest != digest_of(payload):
                    raise ValueError("a payload differs from its digest")
                size = len(payload)
                sizes.append(size)
                digests.append(digest)
                held.append(payload)
            batch["payload_bytes"], batch["payload_digest"] = pd.Series(sizes, dtype="int64"), digests
            if payloads:
                batch["payload"] = held
            yield batch.drop(columns=["parts", "origin"])

    schema = "copies long, page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string" + ", payload binary" * payloads
    rows = grouped.mapInPandas(join, schema)
    rows = rows.withColumn("copies", F.explode(F.sequence(F.lit(1).cast("long"), "copies"))).drop("copies")
    return passed.unionByName(rows)
