"""Packing documents into sequences by cutting-stock column generation.

Every document becomes token ids and an end id. Full sequences are cut off its front; the rest
is rounded up to a length class. A linear program over patterns (how many pieces of each class
one sequence takes) covers the histogram of classes with the fewest sequences: a knapsack dynamic
program over the dual prices finds each next column, and whole parts of the solution are kept.
What rounding leaves is filled by first-fit decreasing. Pieces are ranked within their class
and take the slots of the patterns in order.

The histogram has as many classes as length_limit / unit, whatever the corpus; only it and the patterns
reach the driver. Ranks come from counts of salted parts of each class, so no class is sorted
in one task. Pieces are written to the shared folder once; token ids never are.

Null text: empty, so a document of the end id alone. Repeated rows: each row's pieces are packed;
its place among rows with equal id, text and cut is not defined, and does not show. A null
id stays null. Empty table: no sequences. Other columns are not read.
"""

from __future__ import annotations

import gc
import os
import re
import sys
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tilegraph.llm.common import arrow_batches, materialise, text_or_empty

LENGTH, UNIT, END_ID = 2048, 8, 1
#: Bytes of words and their ids that a worker keeps; an entry takes ENTRY more (two objects and its place in the table).
MOST_CACHED, ENTRY = 72 << 20, 170
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"
#: Latin-1 texts: a letter and the ASCII mark behind it are tokens apart from each other.
SEAM = re.compile(r"(?<=[a-zß-öø-ÿ])(?=[!-&(-/:-@\[-`{-~])")
WIDE = re.compile(r"[^\x00-\xff]")
PLAIN = re.compile(r"[a-zß-öø-ÿ]+")


class WordTokens:
    """Token ids of texts, by a cache of words.

    The tokenizer never joins what white space parts, so a text's ids are those of its words in
    order. Words of Latin letters are encoded many at a time: each ends with a token that has
    the end-of-word suffix.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, normalizers, pre_tokenizers

        self.model = Tokenizer.from_file(path)
        self.lean = Tokenizer.from_file(path)  # for lower-case Latin words, which its steps would leave as they are
        self.lean.normalizer = normalizers.Sequence([])
        self.lean.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        size = self.model.get_vocab_size(with_added_tokens=True)
        self.ends = np.array([(self.model.id_to_token(i) or "").endswith("</w>") for i in range(size)])
        self.cache: dict[str, bytes] = {}
        self.held = 0

    def whole(self, text: str) -> bytes:
        return np.array(self.model.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def learn(self, words: set[str]) -> None:
        plain = [w for w in words if PLAIN.fullmatch(w)]
        for a in range(0, len(plain), 50):
            some = plain[a : a + 50]
            ids = np.array(self.lean.encode_batch_fast([" ".join(some)], add_special_tokens=False)[0].ids, "<u4")
            ends, data = ((np.flatnonzero(self.ends[ids]) + 1) * 4).tolist(), ids.tobytes()
            if len(ends) == len(some) and ends[-1] == len(data):
                self.cache.update(zip(some, (data[x:y] for x, y in zip([0, *ends], ends))))
        for w in words:
            if w not in self.cache:
                self.cache[w] = self.whole(w)
        self.held += sum(len(w) + len(self.cache[w]) + ENTRY for w in words)

    def batch(self, texts: list[str]) -> list[bytes]:
        gc.disable()  # nothing below makes cycles, and the cache is long to walk
        try:
            return self._batch(texts)
        finally:
            gc.enable()

    def _batch(self, texts: list[str]) -> list[bytes]:
        parts = []
        for t in texts:
            if "<|" in t:  # may hold a special token's string
                parts.append(None)
            elif WIDE.search(t):
                parts.append(t.replace("\n", " ").split(" "))
            else:
                parts.append(SEAM.sub(" ", t.lower()).replace("\n", " ").split(" "))
        known = self.cache
        for a in range(0, len(texts), 64):
            new = {w for x in parts[a : a + 64] if x for w in x if w not in known}  # a difference with keys() would walk the whole cache
            if new:
                if self.held > MOST_CACHED:
                    known.clear()
                    self.held, new = 0, {w for x in parts[a : a + 64] if x for w in x}
                self.learn(new)
            for k in range(a, min(a + 64, len(texts))):
                parts[k] = self.whole(texts[k]) if parts[k] is None else b"".join(map(known.__getitem__, parts[k]))
        return parts


def tokens_of(path: str) -> WordTokens:
    """One for each worker process and file, kept between tasks."""
    kept = sys.__dict__.setdefault("_kept_word_tokens", {})
    if path not in kept:
        kept[path] = WordTokens(path)
    return kept[path]


def pieces_of(docs: DataFrame, tokenizer: str, limit: int = LENGTH, ids: bool = False) -> DataFrame:
    """PIECES of each document: full sequences from its front, then the rest. ids: adds the ids."""
    arrow_batches(docs.sparkSession)
    schema = PIECES + ", ids array<int>" * ids
    names = [x.split()[0] for x in schema.split(", ")]

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        end = np.array([END_ID], "<u4").tobytes()
        for batch in batches:
            out = []
            for doc, got in zip(batch["doc_id"], tokens_of(tokenizer).batch(batch["text"].tolist())):
                data, doc = got + end, None if pd.isna(doc) else int(doc)
                n = len(data) // 4
                for a in range(0, n, limit):
                    own = data[4 * a : 4 * (a + limit)]
                    out.append((doc, a, len(own) // 4, zlib.crc32(own), n, *([np.frombuffer(own, "<u4").astype("int32")] if ids else [])))
            yield pd.DataFrame(out, columns=names).astype({"doc_id": "Int64"})

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).mapInPandas(cut, schema)


def knapsack(prices: np.ndarray, capacity: int) -> tuple[float, np.ndarray]:
    """Best total price of pieces (class c takes c + 1 units) that fit the capacity, and how many of each."""
    best, last = np.zeros(capacity + 1), np.zeros(capacity + 1, dtype=int)
    for room in range(1, capacity + 1):
        worth = prices[:room] + best[room - 1 :: -1][:room]
        k = int(np.argmax(worth))
        if worth[k] > best[room - 1] + 1e-12:
            best[room], last[room] = worth[k], k + 1
        else:
            best[room], last[room] = best[room - 1], 0
    pattern, room = np.zeros(len(prices), dtype=int), capacity
    while room > 0:
        if last[room]:
            pattern[last[room] - 1] += 1
            room -= last[room]
        else:
            room -= 1
    return float(best[capacity]), pattern


def inverse_of(matrix: np.ndarray) -> np.ndarray:
    """Gauss-Jordan elimination; small enough to need no threads, which a busy driver would wait for."""
    n = len(matrix)
    work = np.hstack([matrix, np.eye(n)])
    for k in range(n):
        best = k + int(np.argmax(np.abs(work[k:, k])))
        work[[k, best]] = work[[best, k]]
        work[k] /= work[k, k]
        factor = work[:, k].copy()
        factor[k] = 0
        work -= np.multiply.outer(factor, work[k])
    return work[:, n:]


def solve(demand: np.ndarray, capacity: int, rounds: int = 4000) -> tuple[np.ndarray, np.ndarray]:
    """Patterns (rows) and how often the linear program uses each. Classes without demand are left out.

    Revised simplex from the patterns that hold one class only; the inverse of the basis is
    updated by each entering column and made anew now and then.
    """
    classes = np.flatnonzero(demand)
    m = len(classes)
    if not m:
        return np.zeros((0, len(demand)), dtype=int), np.zeros(0)
    basis = np.diag((capacity // (classes + 1)).astype(float))
    inverse, amount = np.diag(1 / np.diag(basis)), demand[classes] / np.diag(basis)
    for k in range(rounds):
        duals = inverse.sum(0)
        prices = np.zeros(len(demand))
        prices[classes] = np.maximum(duals, 0)
        worth, pattern = knapsack(prices, capacity)
        if worth <= 1 + 1e-7:
            break
        column = pattern[classes].astype(float)
        step = (inverse * column).sum(1)
        ratio = np.where(step > 1e-9, amount / np.where(step > 1e-9, step, 1), np.inf)
        out = int(np.argmin(ratio))
        basis[:, out] = column
        if k % 200 == 199:
            inverse = inverse_of(basis)
            amount = np.maximum((inverse * demand[classes]).sum(1), 0)
        else:
            amount = np.maximum(amount - ratio[out] * step, 0)
            amount[out] = ratio[out]
            row = inverse[out] / step[out]
            inverse -= np.multiply.outer(step, row)
            inverse[out] = row
    patterns = np.zeros((m, len(demand)), dtype=int)
    patterns[:, classes] = basis.T.round().astype(int)
    return patterns, amount


def fill(demand: np.ndarray, capacity: int) -> list[np.ndarray]:
    """First-fit decreasing: a pattern for each sequence."""
    rooms: list[int] = []
    out: list[np.ndarray] = []
    for c in range(len(demand) - 1, -1, -1):
        for _ in range(int(demand[c])):
            k = next((k for k, room in enumerate(rooms) if room >= c + 1), len(rooms))
            if k == len(rooms):
                rooms.append(capacity)
                out.append(np.zeros(len(demand), dtype=int))
            rooms[k] -= c + 1
            out[k][c] += 1
    return out


def plan(demand: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """Patterns and whole numbers of sequences that hold the demand exactly."""
    patterns, amount = solve(demand, capacity)
    times = np.floor(amount + 1e-9).astype(np.int64)
    left = demand.astype(np.int64).copy()
    kept, often = [], []
    for k in np.argsort(-times):
        need = patterns[k] > 0
        most = min(int(times[k]), *(int(x) for x in left[need] // patterns[k][need])) if need.any() else 0
        if most > 0:
            left -= most * patterns[k]
            kept.append(patterns[k])
            often.append(most)
    for x in fill(left, capacity):  # at most a few for each pattern
        kept.append(x)
        often.append(1)
    return np.array(kept, dtype=int).reshape(-1, len(demand)), np.array(often, dtype=np.int64)


def ranked(pieces: DataFrame, parts: int) -> DataFrame:
    """Adds rank: the piece's place in its class, from 0, by counts of salted parts of the class."""
    salted = pieces.withColumn("part", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(parts)))
    sizes = salted.groupBy("class", "part").count()
    before = sizes.withColumn("before", F.sum("count").over(Window.partitionBy("class").orderBy("part")) - F.col("count")).drop("count")
    own = F.row_number().over(Window.partitionBy("class", "part").orderBy("doc_id", "start", "ids_crc32", "doc_tokens")) - 1
    return salted.withColumn("own", own).join(before, ["class", "part"]).withColumn("rank", F.col("own") + F.col("before")).drop("own", "before", "part")


def pack(docs: DataFrame, tokenizer: str, limit: int = LENGTH, unit: int = UNIT) -> DataFrame:
    """PIECES with sequence_id and offset for each piece of each document."""
    spark = docs.sparkSession
    pieces = materialise(pieces_of(docs, tokenizer, limit), "pieces").withColumn("class", ((F.col("length") + (unit - 1)) / unit).cast("int") - 1)
    demand = np.zeros(limit // unit, dtype=np.int64)
    for r in pieces.groupBy("class").count().collect():  # a row for each class
        demand[r["class"]] = r["count"]
    patterns, often = plan(demand, limit // unit)
    firsts = np.concatenate([[0], np.cumsum(often)[:-1]]) if len(often) else np.zeros(0, dtype=np.int64)
    slots = {}
    for c in range(len(demand)):
        use = np.flatnonzero(patterns[:, c]) if len(patterns) else np.zeros(0, dtype=int)
        each = patterns[use, c]
        slots[c] = (np.concatenate([[0], np.cumsum(each * often[use])]), each, firsts[use])

    @F.pandas_udf("long")
    def sequence(classes: pd.Series, ranks: pd.Series) -> pd.Series:
        out = np.zeros(len(classes), dtype=np.int64)
        kinds, r = classes.to_numpy(), ranks.to_numpy()
        for c in np.unique(kinds):
            here = kinds == c
            starts, each, first = slots[int(c)]
            k = np.searchsorted(starts, r[here], side="right") - 1
            out[here] = first[k] + (r[here] - starts[k]) // each[k]
        return pd.Series(out)

    parts = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    placed = ranked(pieces, parts).withColumn("sequence_id", sequence("class", "rank"))
    order = Window.partitionBy("sequence_id").orderBy(F.desc("length"), "doc_id", "start", "ids_crc32", "rank")
    placed = placed.withColumn("offset", F.coalesce(F.sum("length").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).cast("long"))
    return placed.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")


def padded_length(tokens: Column, limit: int = LENGTH) -> Column:
    """Length that a sequence of so many tokens is stored with: the limit, but a power of two stays."""
    return F.when(tokens.bitwiseAND(tokens - 1) == 0, tokens).otherwise(F.lit(limit))


def summary(packed: DataFrame, limit: int = LENGTH) -> DataFrame:
    """(sequences, tokens, padding) of pieces that pack() placed."""
    each = packed.groupBy("sequence_id").agg(F.sum("length").alias("tokens"))
    padding = F.coalesce(F.sum(padded_length(F.col("tokens"), limit) - F.col("tokens")), F.lit(0)).cast("long")
    return each.agg(F.count(F.lit(1)).alias("sequences"), F.coalesce(F.sum("tokens"), F.lit(0)).cast("long").alias("tokens"), padding.alias("padding"))
