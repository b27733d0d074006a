"""SentencePiece encoding and decoding, with a max-plus scan over chunks of giant documents.

A byte-pair model's segmentation is the one path through the lattice of pieces on which every two
neighbouring pieces are what the merges make of their joined string. So the path can be found
by a scan: the state at a boundary between chunks is the piece that reaches up to or over it,
and a chunk is a matrix from states at its begin to states at its end, its entries the best sum
of piece scores or minus infinity without a path. Max-plus products of matrices are associative, so they are combined as
a tree: the product of each run of SEGMENT chunks in a task of its own, then those of a document; from the
state at a run's end its tasks walk back to one state at each boundary, and every chunk then traces its own pieces.
No piece of these models goes on over a space, so inside a chunk only the parts before its first and behind its last word
start depend on the states. At a word start there is one state, so a word between is a matrix of one cell: its own best
path, found by the same scan and kept by a worker for the next time.

Every text goes this way, in one task where it has at most SEGMENT chunks. The library only reads the model and decodes;
the ids are those that it gives.

Null or empty text: no ids. Repeated rows each get a result. Empty table: empty result. One task holds
the matrices of one run, or one product for each SEGMENT * CHUNK characters of a document. Other columns are not read.
"""

from __future__ import annotations

import gc
import re
import sys
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import arrow_batches, materialise, text_or_empty

CHUNK, SEGMENT = 16_384, 64
#: Bytes of words and their ids that a worker keeps (an entry takes ENTRY more), and pairs of pieces: some 350 MB together.
MOST_CACHED, ENTRY, MOST_PAIRS = 256 << 20, 190, 500_000
SPACE = "▁"
UNIT = re.compile(f"{SPACE}+[^{SPACE}]*|[^{SPACE}]+")
LINE_UNIT = re.compile(f"{SPACE}+[^{SPACE}\n]*|\n|[^{SPACE}\n]+")
START = re.compile(f"(?<=[^{SPACE}]){SPACE}")
NEVER = float("-inf")


class Pieces:
    """A byte-pair model: the library, its pieces, and the lattice of its segmentations."""

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        m, size = self.model, self.model.get_piece_size()
        self.ids = {m.id_to_piece(i): i for i in range(size) if not (m.is_control(i) or m.is_unknown(i) or m.is_byte(i) or m.is_unused(i))}
        self.scores = {p: m.get_score(i) for p, i in self.ids.items()}
        self.byte_ids = {int(m.id_to_piece(i)[3:5], 16): i for i in range(size) if m.is_byte(i)}
        self.longest = max(map(len, self.ids))
        self.backwards: dict = {}  # tree of the pieces' characters from their ends; a piece is at ""
        for x in self.ids:
            node = self.backwards
            for c in reversed(x):
                node = node.setdefault(c, {})
            node[""] = x
        self.packed = {x: np.array([i], "<u4").tobytes() for x, i in self.ids.items()}
        if any(SPACE in p.strip(SPACE) or p.rstrip(SPACE) != p and p.strip(SPACE) for p in self.ids):
            raise ValueError("a piece goes on over a space")
        self.bytes = [bytes([int(m.id_to_piece(i)[3:5], 16)]) if m.is_byte(i) else b"" if m.is_control(i) else m.id_to_piece(i).replace(SPACE, " ").encode() for i in range(size)]
        self.unit = UNIT if any("\n" in x for x in self.ids) else LINE_UNIT  # a line end that no piece holds has one state on both sides
        self.known: dict[str, bytes] = {}
        self.held = 0
        self.pairs: dict[tuple[str, str], bool] = {}

    def words(self, units: list[str]) -> list[bytes]:
        """Ids (little-endian, 32 bits) of words, each by its own best path."""
        known = self.known
        if self.held > MOST_CACHED:
            known.clear()
            self.held = 0
        for u in {u for u in units if u not in known}:
            known[u] = b"".join(map(self.id_bytes, self.best(u)))
            self.held += 2 * len(u) + len(known[u]) + ENTRY
        return [known[u] for u in units]

    def best(self, s: str) -> list[str]:
        """Pieces of the best path from the only state at the begin of s to its end.

        Before any character one piece alone ends a path (the others' sums are minus infinity), so the scan keeps
        one state at each and asks for no more where a piece fits.
        """
        last, tree, pairs, longest = [""], self.backwards, self.pairs, self.longest
        for at in range(1, len(s) + 1):
            node, pieces = tree, []
            for c in s[at - longest if at > longest else 0 : at][::-1]:
                if (node := node.get(c)) is None:
                    break
                if "" in node:
                    pieces.append(node[""])
            while len(pieces) > 1:
                piece = pieces.pop()
                before = last[at - len(piece)]
                if not before or pairs.get((before, piece)) or self.fits(before, piece):
                    break
            else:
                piece = pieces[0] if pieces else s[at - 1]  # a character that is no piece: none goes over it
            last.append(piece)
        out, at = [], len(s)
        while at:
            out.append(last[at])
            at -= len(last[at])
        return out[::-1]

    def best_end(self, found: dict, end: int) -> tuple[float, tuple[int, int] | None]:
        """Best sum and last piece of the paths that end at `end`."""
        return max(((found[a, end][0], (a, end)) for a in range(max(0, end - self.longest), end) if (a, end) in found), default=(NEVER, None))

    def ids_along(self, s: str, found: dict, at: tuple[int, int] | None) -> bytes:
        steps = []
        while at is not None:
            steps.append(at)
            at = found[at][1]
        return b"".join(self.id_bytes(s[x:y]) for x, y in reversed(steps))

    def whole(self, text: str, chunk: int = CHUNK) -> bytes:
        """Ids of a text: its chunks' matrices, the states that they choose, and each chunk's pieces."""
        if not text:
            return b""
        s = SPACE + text.replace(" ", SPACE)
        parts = []
        for begin in range(0, len(s), chunk):
            end, low = min(begin + chunk, len(s)), max(0, begin - self.longest)
            parts.append((s[low : end + self.longest], begin - low, end - low))
        at = chosen_states([self.transfer(*x) for x in parts])
        return b"".join(self.trace(*x, i, j) for x, i, j in zip(parts, at, at[1:]))

    def merged(self, string: str) -> list[str]:
        """Pieces of a short string: the best scored neighbours merge first, of equals the leftmost."""
        parts = list(string)
        while len(parts) > 1:
            found = [(self.scores.get(a + b, NEVER), -k) for k, (a, b) in enumerate(zip(parts, parts[1:]))]
            score, k = max(found)
            if score == NEVER:
                break
            parts[-k : 2 - k] = [parts[-k] + parts[1 - k]]
        return parts

    def fits(self, a: str, b: str) -> bool:
        """Whether piece b may follow piece a."""
        if b[0] == SPACE and a[-1] != SPACE:
            return True
        got = self.pairs.get((a, b))
        if got is None:
            if len(self.pairs) > MOST_PAIRS:
                self.pairs.clear()
            got = self.pairs[a, b] = self.merged(a + b) == [a, b]
        return got

    def id_bytes(self, piece: str) -> bytes:
        """Ids of a piece; a character that is none falls back to its bytes."""
        own = self.packed.get(piece)
        return np.array([self.byte_ids[b] for b in piece.encode()], "<u4").tobytes() if own is None else own

    def states(self, s: str, at: int) -> list[tuple[int, int]]:
        """Spans of pieces that begin before `at` and end on or behind it, in order."""
        if at == 0:
            return [(0, 0)]
        return [(a, b) for a in range(max(0, at - self.longest), at) for b in range(at, min(len(s), a + self.longest) + 1) if s[a:b] in self.ids or (a, b) == (at - 1, at)]

    def paths(self, s: str, before: str | None, begin: int, end: int) -> dict[tuple[int, int], tuple[float, tuple | None]]:
        """Best score and last step to each piece that can be reached from `begin`, up to those that reach `end`."""
        best: dict[tuple[int, int], tuple[float, tuple | None]] = {}
        ends: dict[int, list[tuple[int, int]]] = {}
        for a in range(begin, end):
            if a == begin:
                came = [None]
            elif a in ends:
                came = ends[a]
            else:
                continue
            for b in range(a + 1, min(len(s), a + self.longest) + 1):
                piece = s[a:b]
                own = self.scores.get(piece, 0.0 if b == a + 1 else None)
                if own is None:
                    continue
                for c in came:
                    last = before if c is None else s[c[0] : c[1]]
                    if last is not None and not self.fits(last, piece):
                        continue
                    score = own + (best[c][0] if c else 0.0)
                    if (a, b) not in best or score > best[a, b][0]:
                        if (a, b) not in best:
                            ends.setdefault(b, []).append((a, b))
                        best[a, b] = (score, c)
        return best

    def split(self, s: str, begin: int, end: int) -> tuple[int | None, int | None]:
        """First and last word start in [begin, end), a space mark behind another character."""
        found = START.search(s, begin, end)  # looks behind begin, too
        if not found:
            return None, None
        last = end
        while (last := s.rindex(SPACE, begin, last)) == 0 or s[last - 1] == SPACE:
            pass
        return found.start(), last

    def transfer(self, s: str, begin: int, end: int) -> np.ndarray:
        """Max-plus matrix of the chunk [begin, end) of s, which has `longest` more characters on both sides, if there are."""
        into, out = self.states(s, begin), self.states(s, end)
        first, last = self.split(s, begin, end)
        matrix = np.full((len(into), len(out)), NEVER)
        tail = self.paths(s, None, last, end) if first is not None else {}
        for i, (a, b) in enumerate(into):
            before = s[a:b] if b > a else None
            if first is None or b > first:
                found = self.paths(s, before, b, end)
                for j, span in enumerate(out):
                    if span in found:
                        matrix[i, j] = found[span][0]
                    elif span == (a, b):
                        matrix[i, j] = 0.0
                continue
            head = self.paths(s, before, b, first)
            score = 0.0 if b == first else self.best_end(head, first)[0]
            for j, span in enumerate(out):
                if span in tail:
                    matrix[i, j] = score + tail[span][0]
        return matrix

    def trace(self, s: str, begin: int, end: int, i: int, j: int) -> bytes:
        """Ids of the chunk's own pieces, from state i at its begin to state j at its end."""
        (a, b), span = self.states(s, begin)[i], self.states(s, end)[j]
        first, last = self.split(s, begin, end)
        before = s[a:b] if b > a else None

        if first is None or b > first:
            return b"" if span == (a, b) else self.ids_along(s, self.paths(s, before, b, end), span)
        out = b""
        if b < first:
            head = self.paths(s, before, b, first)
            out = self.ids_along(s, head, self.best_end(head, first)[1])
        return out + b"".join(self.words(self.unit.findall(s[first:last]))) + self.ids_along(s, self.paths(s, None, last, end), span)

    def decode(self, ids: np.ndarray) -> str:
        return b"".join(map(self.bytes.__getitem__, ids.tolist())).decode("utf-8", "replace").removeprefix(" ")


def maxplus(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return (a[:, :, None] + b[None, :, :]).max(1)


def pieces_of(path: str) -> Pieces:
    """One for each worker process and file, kept between tasks."""
    kept = sys.__dict__.setdefault("_kept_pieces", {})
    if path not in kept:
        kept[path] = Pieces(path)
    return kept[path]


def product(matrices: list[np.ndarray]) -> np.ndarray:
    """Max-plus product of matrices in order, by halves."""
    while len(matrices) > 1:
        matrices = [maxplus(*matrices[k : k + 2]) if k + 1 < len(matrices) else matrices[k] for k in range(0, len(matrices), 2)]
    return matrices[0]


def chosen_states(matrices: list[np.ndarray], before: np.ndarray | None = None, end: int | None = None) -> list[int]:
    """The state at each boundary of the matrices, given the best sums before the first (one row) and the state behind the last."""
    prefixes = [np.zeros((1, 1)) if before is None else before]
    for m in matrices:
        prefixes.append(maxplus(prefixes[-1], m))
    at = [int(np.argmax(prefixes[-1][0])) if end is None else end]
    for behind, m in zip(reversed(prefixes[:-1]), reversed(matrices)):
        at.append(int(np.argmax(behind[0] + m[:, at[-1]])))
    return at[::-1]


def encode_chunked(docs: DataFrame, model: str, chunk: int, segment: int) -> DataFrame:
    """doc_id, parts (arrays of binary ids in order) of rows (doc_id, text): chunks of a text in many tasks."""
    longest = pieces_of(model).longest
    marked = F.concat(F.lit(SPACE), F.translate("text", " ", SPACE))
    rows = docs.select("doc_id", marked.alias("s")).withColumn("key", F.monotonically_increasing_id())
    n = F.length("s")
    rows = rows.withColumn("i", F.explode(F.sequence(F.lit(0), ((n - 1) / chunk).cast("int"))))
    low = F.greatest(F.col("i") * chunk - longest, F.lit(0))
    begin, end = F.col("i") * chunk - low, F.least((F.col("i") + 1) * chunk, n) - low
    parts = rows.select("key", "doc_id", "i", F.substring("s", low + 1, F.lit(chunk + 2 * longest)).alias("s"), begin.alias("a"), end.alias("b"))
    parts = materialise(parts.repartition("key", "i"), "chunks")  # keys are fixed from here on

    def transfers(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            made = [pieces_of(model).transfer(s, a, b) for s, a, b in zip(batch["s"], batch["a"], batch["b"])]
            yield pd.DataFrame({"key": batch["key"], "run": batch["i"] // segment, "i": batch["i"], "rows": [m.shape[0] for m in made], "cells": [m.tobytes() for m in made]})

    def matrices_of(group: pd.DataFrame) -> list[np.ndarray]:
        return [np.frombuffer(c).reshape(r, -1) for r, c in zip(group["rows"], group["cells"])]

    def of_run(group: pd.DataFrame) -> pd.DataFrame:
        m = product(matrices_of(group.sort_values("i")))
        return pd.DataFrame({"key": group["key"].iloc[:1], "run": group["run"].iloc[:1], "rows": [m.shape[0]], "cells": [m.tobytes()]})

    def of_document(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values("run")
        matrices = matrices_of(group)
        at, before = chosen_states(matrices), [np.zeros((1, 1))]
        for m in matrices[:-1]:
            before.append(maxplus(before[-1], m))
        return pd.DataFrame({"key": group["key"], "run": group["run"], "before": [x.tobytes() for x in before], "end": at[1:]})

    def inside_run(chunks: pd.DataFrame, ends: pd.DataFrame) -> pd.DataFrame:
        chunks = chunks.sort_values("i")
        at = chosen_states(matrices_of(chunks), np.frombuffer(ends["before"].iloc[0]).reshape(1, -1), int(ends["end"].iloc[0]))
        return pd.DataFrame({"key": chunks["key"], "i": chunks["i"], "into": at[:-1], "out": at[1:]})

    def trace(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            ids = [pieces_of(model).trace(*x) for x in zip(batch["s"], batch["a"], batch["b"], batch["into"], batch["out"])]
            yield pd.DataFrame({"key": batch["key"], "doc_id": batch["doc_id"].astype("Int64"), "i": batch["i"], "ids": ids})

    made = parts.select("key", "i", "s", "a", "b").mapInPandas(transfers, "key long, run int, i int, rows int, cells binary")
    matrices = materialise(made, "matrices")
    runs = matrices.groupBy("key", "run").applyInPandas(of_run, "key long, run int, rows int, cells binary")
    ends = runs.groupBy("key").applyInPandas(of_document, "key long, run int, before binary, end int")
    states = matrices.groupBy("key", "run").cogroup(ends.groupBy("key", "run")).applyInPandas(inside_run, "key long, i int, into int, out int")
    traced = parts.join(states, ["key", "i"]).mapInPandas(trace, "key long, doc_id long, i int, ids binary")
    ordered = traced.groupBy("key").agg(F.first("doc_id").alias("doc_id"), F.sort_array(F.collect_list(F.struct("i", "ids"))).alias("parts"))
    return ordered.select("doc_id", F.transform("parts", lambda p: p["ids"]).alias("parts"))


def encode(docs: DataFrame, model: str, chunk: int = CHUNK, segment: int = SEGMENT) -> DataFrame:
    """doc_id, n_tokens, ids (array) for each row."""
    arrow_batches(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))

    def in_task(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        gc.disable()  # nothing below makes cycles, and what a worker keeps is long to walk
        try:
            for batch in batches:
                p = pieces_of(model)
                ids = [np.frombuffer(p.whole(t, chunk), "<i4") for t in batch["text"]]
                yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "n_tokens": [len(x) for x in ids], "ids": ids})
        finally:
            gc.enable()

    def unpack(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            ids = [np.frombuffer(b"".join(x), "<i4") for x in batch["parts"]]
            yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "n_tokens": [len(x) for x in ids], "ids": ids})

    told = "doc_id long, n_tokens long, ids array<int>"
    one_run = F.length("text") < chunk * segment  # a mark goes before the text
    return rows.filter(one_run).mapInPandas(in_task, told).unionByName(encode_chunked(rows.filter(~one_run), model, chunk, segment).mapInPandas(unpack, told))


def decode(rows: DataFrame, model: str) -> DataFrame:
    """Columns of rows, and text: what the ids (array) stand for."""
    arrow_batches(rows.sparkSession)

    @F.pandas_udf("string")
    def text(ids: pd.Series) -> pd.Series:
        return pd.Series([pieces_of(model).decode(np.asarray(x)) for x in ids], dtype=object)

    return rows.withColumn("text", text("ids"))
