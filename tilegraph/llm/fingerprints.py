"""Document fingerprints by content-defined chunking.

A gear hash of the last 32 bytes marks possible chunk ends; below the normal chunk size a
stricter mask holds, above it a looser one, so sizes gather around the normal size. Since ends
depend on nearby bytes only, an insertion shifts chunks without changing most of them. A
fingerprint lists the distinct chunk digests with their lengths; the likeness of one to another
is the share of its length whose chunks the other has too.

Neighbours by id: rows are dealt into ranges of ids (bounds from all rows), sorted within each
range and streamed, and the first row of each range is also sent to the range before it, so the
texts are shuffled once and no task holds a range in memory.

Null text: empty. Empty texts have an empty fingerprint; two empty ones have likeness 1, an
empty and another 0. Rows with equal ids follow each other by text; a null id comes first.
Empty table: empty result. Other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tilegraph.llm.common import arrow_batches, text_or_empty

REACH = 32
LEAST, NORMAL, MOST = 12, 32, 128
#: Bytes of text that a range of ids should hold, and the most ranges (their bounds are sent to every task).
RANGE_BYTES, MOST_RANGES = 64 << 20, 20_000
STRICT, LOOSE = np.uint32(0xFC000000), np.uint32(0xF0000000)
SCHEMA = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def gear_table() -> np.ndarray:
    return np.random.default_rng(20240229).integers(0, 2**32, 256, dtype=np.uint32)


def gear_hash(data: np.ndarray, table: np.ndarray) -> np.ndarray:
    """For each byte, the sum of the gear values of the 32 bytes up to it, each shifted by its distance."""
    h = table[data]
    width = 1
    while width < REACH:
        wider = h.copy()
        wider[width:] += h[:-width] << np.uint32(width)
        h, width = wider, 2 * width
    return h


def chunk_ends(loose: list[int], strict: set[int], size: int) -> list[int]:
    """Ends of the chunks of one text; loose: possible ends in order, strict: those that the strict mask allows."""
    ends, start, k, n = [], 0, 0, len(loose)
    while size - start > LEAST:
        first, normal, last = start + LEAST, start + NORMAL, min(start + MOST, size)
        while k < n and loose[k] < first:
            k += 1
        at = last
        while k < n and loose[k] <= last:
            x = loose[k]
            if x >= normal or x in strict:
                at = x
                break
            k += 1
        ends.append(at)
        start = at
    if start < size:
        ends.append(size)
    return ends


def chunk_sets(texts: list[bytes], table: np.ndarray) -> list[dict[int, int]]:
    """For each text, its distinct chunk digests with their lengths."""
    gap = b"\0" * REACH
    joined = gap + gap.join(texts) + gap
    h = gear_hash(np.frombuffer(joined, np.uint8), table)
    loose = np.flatnonzero((h & LOOSE) == 0)
    strict = (h[loose] & STRICT) == 0
    out, at = [], REACH
    for text in texts:
        a, b = np.searchsorted(loose, (at, at + len(text)))
        ends = loose[a:b] - (at - 1)
        found, start = {}, 0
        for end in chunk_ends(ends.tolist(), set(ends[strict[a:b]].tolist()), len(text)):
            found[xxhash.xxh3_64_intdigest(text[start:end])] = end - start
            start = end
        out.append(found)
        at += len(text) + REACH
    return out


def fingerprint(found: dict[int, int]) -> str:
    return " ".join(f"{d:016x}{n:x}" for d, n in sorted(found.items()))


def parse(text: str) -> dict[int, int]:
    return {int(x[:16], 16): int(x[16:], 16) for x in text.split()}


def likeness(a: dict[int, int], b: dict[int, int]) -> float:
    """Share of the length of a's chunks that b has too."""
    total = sum(a.values())
    return sum(n for d, n in a.items() if d in b) / total if total else float(not b)


def of_texts(docs: DataFrame) -> DataFrame:
    """Columns doc_id, fingerprint: for use outside the comparison of neighbours."""
    arrow_batches(docs.sparkSession)
    table = gear_table()

    @F.pandas_udf("string")
    def made(texts: pd.Series) -> pd.Series:
        return pd.Series([fingerprint(x) for x in chunk_sets([t.encode() for t in texts], table)])

    return docs.select("doc_id", made(text_or_empty()).alias("fingerprint"))


def with_neighbours(docs: DataFrame) -> DataFrame:
    """SCHEMA for each document: its fingerprint, the edited text's, and the likeness to it and to the next's."""
    spark = docs.sparkSession
    arrow_batches(spark)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    held = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(2, int(spark.conf.get("spark.sql.shuffle.partitions")), min(held // RANGE_BYTES, MOST_RANGES))
    bounds = rows.select(F.percentile_approx("doc_id", [k / n for k in range(1, n)], 10 * MOST_RANGES).alias("b")).first()["b"] or []
    edges = np.unique(np.array(bounds, dtype=np.int64))
    n = len(edges) + 1

    @F.pandas_udf("int")
    def range_of(ids: pd.Series) -> pd.Series:
        return pd.Series(np.where(ids.isna(), 0, np.searchsorted(edges, ids.fillna(0).astype("int64"), side="right"))).astype("int32")

    dealt = rows.withColumn("part", range_of("doc_id"))
    place = F.struct(F.col("doc_id").isNotNull().alias("some"), "doc_id")
    firsts = dealt.groupBy("part").agg(F.min(place).alias("k"))  # a row for each range
    one = Window.orderBy("part")
    halo = firsts.withColumn("to", F.coalesce(F.lag("part").over(one), F.max("part").over(one.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))))
    heads = rows.withColumn("k", place).join(F.broadcast(halo), "k").groupBy("k", "to").agg(F.min("text").alias("text"), F.min("doc_id").alias("doc_id"))
    both = dealt.select("part", F.lit(0).alias("halo"), "doc_id", "text").unionByName(heads.select(F.col("to").alias("part"), F.lit(1).alias("halo"), "doc_id", "text"))
    both = both.repartitionById(n, "part").sortWithinPartitions("part", "halo", "doc_id", "text")
    table = gear_table()

    def stream(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        before = None
        for batch in batches:
            own = chunk_sets([t.encode() for t in batch["text"]], table)
            todo = []
            for part, is_halo, doc, text, found in zip(batch["part"], batch["halo"], batch["doc_id"], batch["text"], own):
                if before and not before[1]:
                    k = len(before[3]) // 4
                    todo.append((before, before[3][: len(before[3]) - k] + text[:k], found))
                before = (part, is_halo, doc, text, found)
            edited = [x[1].encode() for x in todo]
            out = []
            for ((_, _, doc, text, found), _, after), data, changed in zip(todo, edited, chunk_sets(edited, table)):
                out.append((None if pd.isna(doc) else int(doc), len(text), hashlib.sha256(data).hexdigest(), fingerprint(found), fingerprint(changed), likeness(found, changed), likeness(found, after)))
            if out:
                yield pd.DataFrame(out, columns=[x.split()[0] for x in SCHEMA.split(", ")]).astype({"doc_id": "Int64"})

    return both.mapInPandas(stream, SCHEMA)
