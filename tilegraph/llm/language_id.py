"""Language identification by Bayesian fusion of evidence.

Languages: the two-letter codes of the labels, those with LEAST_ROWS rows if any has them.
Text: a multinomial over hashed byte trigrams of its letters for each language, fitted on about `max_rows`
labelled rows (an equal share for each language, drawn by hash of their id); a text's mean log-likelihood counts as
much as min(trigrams, STRENGTH) independent trigrams. Other languages and gibberish: half of the
labelled rows score the others with a model of their own; a text whose mean is below
all but RARE of them for every language, by more than a text of its length may miss, is of none: language
"other", confidence 0, rejected, and no evidence for its host. Declared markup language and address
suffix: fixed chances of a right declaration. Host: a prior from counts of the languages that
text and declaration give to the host's rows, smoothed towards its suffix's, and that towards
all rows'. The posterior is the normalised product.

The counts come from one grouped aggregation over all rows (a row for each host and task is
shuffled); priors are joined back, broadcast if few. Texts are read once and never shuffled.

Null or empty text, or one without letters: language "und", confidence 0, rejected. Null
declaration, suffix or host: no evidence from it. Repeated rows each count and get a result.
Empty table: empty result. Without labelled rows the text gives no evidence. Other columns are
not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import arrow_batches, join_bounded, materialise, text_or_empty

#: Languages where no row is labelled.
LANGUAGES = ("de", "en", "es", "fr")
#: Address suffixes that speak for a language.
SUFFIXES = {"de": "de", "at": "de", "es": "es", "mx": "es", "ar": "es", "fr": "fr", "uk": "en", "us": "en", "au": "en"}
BUCKETS, MAX_ROWS, STRENGTH = 1 << 16, 4_000, 200
RIGHT_DECLARED, RIGHT_SUFFIX = 0.9, 0.6
PRIOR_ROWS = 20.0
LEAST_CONFIDENCE = 0.6
#: Calibration: rows a language needs, share of its rows that may be below the floor, standard errors that a short text may miss it by.
LEAST_ROWS, RARE, MISS = 10, 0.001, 14


def trigrams(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bucket at each byte (a trigram's first), where each text begins, how many trigrams it has."""
    joined = np.frombuffer(b"".join(t + b"  " for t in texts) + b"  ", np.uint8).astype(np.uint32)
    code = ((joined[:-2] << 10) ^ (joined[1:-1] << 5) ^ joined[2:]) & (BUCKETS - 1)
    sizes = np.array([len(t) for t in texts], dtype=np.int64)
    starts = np.concatenate([[0], np.cumsum(sizes + 2)[:-1]])
    return code, starts, sizes


#: Bytes that aren't letters, as spaces: numbers, marks and addresses speak for no language.
LETTERS = bytes(c if 97 <= c < 123 or c >= 128 else 32 for c in range(256))


def letters_of(text: str) -> bytes:
    """Lower-case letters of a text, words apart by a space."""
    return b" ".join(text.encode().lower().translate(LETTERS).split())


def code_of(column: str) -> Column:
    return F.lower(F.substring(column, 1, 2))


def languages_of(rows: DataFrame) -> dict[str, int]:
    """Languages of the labels and how many rows each has, in order of the codes."""
    found = rows.filter(F.col("id").isNotNull()).groupBy(code_of("label").alias("label")).count().filter(F.col("label").rlike("^[a-z]{2}$"))
    counts = {r["label"]: r["count"] for r in found.orderBy("label").collect()}  # two letters: 676 at most
    return {k: n for k, n in counts.items() if n >= LEAST_ROWS} or counts


def means_of(data: list[bytes], model: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Mean log-likelihood of each text (row) in each language, and how many trigrams it has."""
    code, starts, sizes = trigrams(data)
    n = np.maximum(sizes, 1)
    edges = np.stack([starts, starts + sizes], axis=1).ravel()  # what stands between two texts belongs to neither
    sums = np.stack([np.add.reduceat(row[code], edges)[::2] for row in model], axis=1).astype(float)
    return np.where(sizes[:, None] > 0, sums, 0.0) / n[:, None], n


def fit(rows: DataFrame, max_rows: int = MAX_ROWS) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
    """Languages, log chances (a row for each), floors of the mean, and how far a trigram strays, from rows with columns id, text, label."""
    arrow_batches(rows.sparkSession)
    counts = languages_of(rows)
    if not counts:
        none = np.full((len(LANGUAGES), BUCKETS), -math.log(BUCKETS), np.float32)
        return list(LANGUAGES), none, np.full(len(LANGUAGES), -np.inf), np.zeros(len(LANGUAGES))
    known, share, top = list(counts), max(max_rows // len(counts), 1), 1 << 30
    least = F.create_map(*(F.lit(x) for k, n in counts.items() for x in (k, -(-top * share // n))))
    drawn = rows.withColumn("label", code_of("label")).filter(F.col("id").isNotNull() & F.col("label").isin(*known))
    chosen = drawn.filter(F.pmod(F.xxhash64("id"), F.lit(top)) < least[F.col("label")])
    chosen = materialise(chosen.select(text_or_empty().alias("text"), "label", F.pmod(F.xxhash64(F.lit(1), "id"), F.lit(2)).alias("half")), "labelled").coalesce(16)

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        counts = {}
        for batch in batches:
            for text, label, half in zip(batch["text"], batch["label"], batch["half"]):
                code, _, sizes = trigrams([letters_of(text)])
                counts[label, half] = counts.get((label, half), 0) + np.bincount(code[: int(sizes[0])], minlength=BUCKETS)
        yield pd.DataFrame({"label": [k for k, _ in counts], "half": [h for _, h in counts], "counts": [c.astype("<i8").tobytes() for c in counts.values()]}, dtype=object)

    halves = np.zeros((2, len(known), BUCKETS))
    for r in chosen.mapInPandas(count, "label string, half long, counts binary").toLocalIterator():  # at most 32 for each language
        halves[r["half"], known.index(r["label"])] += np.frombuffer(r["counts"], "<i8")
    chances = lambda total: np.log((total + 0.5) / (total + 0.5).sum(1, keepdims=True)).astype(np.float32)
    first = chances(halves[0])

    def judge(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for text, label in zip(batch["text"], batch["label"]):
                data = letters_of(text)
                if data:
                    values = first[known.index(label)][trigrams([data])[0]]
                    out.append((label, len(data), float(values.mean()), float(values.std())))
            yield pd.DataFrame(out, columns=["label", "n", "mean", "spread"])

    judged = chosen.filter("half = 1").mapInPandas(judge, "label string, n long, mean double, spread double").toPandas()  # about max_rows / 2
    floors, spreads = np.full(len(known), -np.inf), np.zeros(len(known))
    for k, label in enumerate(known):
        own = judged[judged["label"] == label]
        if len(own) and halves[0, k].any():
            long = own[own["n"] >= own["n"].clip(upper=STRENGTH).median()]
            floors[k], spreads[k] = long["mean"].quantile(RARE), own["spread"].median()
    return known, chances(halves.sum(0)), floors, spreads


def text_evidence(rows: DataFrame, model: np.ndarray, floors: np.ndarray, spreads: np.ndarray, keep: list[str]) -> DataFrame:
    """Columns `keep`, _letters, _near (booleans; near: like one of the languages) and one log-likelihood for each language (array)."""
    arrow_batches(rows.sparkSession)
    @F.pandas_udf("letters boolean, near boolean, evidence array<double>")
    def score(texts: pd.Series) -> pd.DataFrame:
        data = [letters_of(t) for t in texts]
        letters, near, out = [], [], []
        for a in range(0, len(data), 200):
            some = data[a : a + 200]
            means, n = means_of(some, model)
            near += (means >= floors - MISS * spreads / np.sqrt(n)[:, None]).any(axis=1).tolist()
            out += list(means * np.minimum(n, STRENGTH)[:, None])
            letters += [bool(t) for t in some]
        return pd.DataFrame({"letters": pd.Series(letters, dtype=bool), "near": pd.Series(near, dtype=bool), "evidence": pd.Series(out, dtype=object)})

    return rows.withColumn("_s", score("text")).select(*keep, F.col("_s.letters").alias("_letters"), F.col("_s.near").alias("_near"), F.col("_s.evidence").alias("_evidence"))


def chance(column: Column, language: str, right: float, known: list[str]) -> Column:
    wrong = (1 - right) / max(len(known) - 1, 1)
    return F.when(column == language, F.lit(math.log(right))).when(column.isin(*known), F.lit(math.log(wrong))).otherwise(F.lit(0.0))


def best_of(scores: list[Column], known: list[str]) -> Column:
    return F.array_max(F.array(*(F.struct(s.alias("s"), F.lit(lang).alias("l")) for s, lang in zip(scores, known))))["l"]


def identify(rows: DataFrame, keep: list[str], labelled: DataFrame | None = None) -> DataFrame:
    """Columns `keep`, language, confidence, text_language and kept for rows with id, text, declared, host, suffix.

    labelled: rows with id, text, label to fit the text model on; where not given, the rows themselves have a label, which
    is read for nothing else.
    """
    known, model, floors, spreads = fit(rows if labelled is None else labelled)
    speaks = F.create_map(*(F.lit(x) for kv in SUFFIXES.items() for x in kv))
    rows = rows.withColumns({"_declared": code_of("declared"), "_speaks": speaks[F.lower("suffix")], "_host": F.coalesce("host", F.lit("")), "_suffix": F.coalesce("suffix", F.lit(""))})
    scored = text_evidence(rows, model, floors, spreads, [*keep, "_declared", "_speaks", "_host", "_suffix"])
    ours, neither = F.col("_letters") & F.col("_near"), F.when(F.col("_letters"), "other").otherwise("und")
    text = [F.get("_evidence", F.lit(k)) for k in range(len(known))]
    own = [t + chance(F.col("_declared"), lang, RIGHT_DECLARED, known) + chance(F.col("_speaks"), lang, RIGHT_SUFFIX, known) for t, lang in zip(text, known)]
    scored = scored.withColumns({f"_e{k}": e for k, e in enumerate(own)} | {"_guess": F.when(ours, best_of(own, known)), "_text_language": F.when(ours, best_of(text, known)).otherwise(neither)})
    scored = materialise(scored.drop("_evidence", "_speaks"), "evidence")

    counts = scored.groupBy("_suffix", "_host").agg(*(F.count(F.when(F.col("_guess") == lang, 1)).alias(f"_n{k}") for k, lang in enumerate(known)))
    counts = materialise(counts, "hosts")
    size = range(len(known))
    total = lambda at: reduce(lambda a, b: a + b, (F.col(f"{at}{k}") for k in size))
    everywhere = counts.agg(*(F.coalesce(F.sum(f"_n{k}"), F.lit(0)).alias(f"_a{k}") for k in size)).first()
    base = [(everywhere[f"_a{k}"] + 1) / (sum(everywhere) + len(known)) for k in size]
    suffixes = counts.groupBy("_suffix").agg(*(F.sum(f"_n{k}").alias(f"_s{k}") for k in size))
    suffixes = suffixes.select("_suffix", *((F.col(f"_s{k}") + PRIOR_ROWS * base[k]).alias(f"_p{k}") for k in size)).withColumn("_t", total("_p"))
    hosts = counts.join(suffixes, "_suffix").select("_suffix", "_host", *(((F.col(f"_n{k}") + PRIOR_ROWS * F.col(f"_p{k}") / F.col("_t")) / (total("_n") + PRIOR_ROWS)).alias(f"_h{k}") for k in size))
    df = join_bounded(scored, materialise(hosts, "priors"), ["_suffix", "_host"], "left")
    df = df.withColumns({f"_z{k}": F.col(f"_e{k}") + F.log(f"_h{k}") for k in size})
    top = F.array_max(F.array(*(F.col(f"_z{k}") for k in size)))
    df = df.withColumns({"_top": top, "_sum": reduce(lambda a, b: a + b, (F.exp(F.col(f"_z{k}") - top) for k in size))})
    df = df.withColumns({"_language": F.when(ours, best_of([F.col(f"_z{k}") for k in size], known)).otherwise(neither), "_confidence": F.when(ours, F.round(1 / F.col("_sum"), 6)).otherwise(0.0)})
    return df.select(*keep, F.col("_language").alias("language"), F.col("_confidence").alias("confidence"), F.col("_text_language").alias("text_language"), (F.col("_confidence") >= LEAST_CONFIDENCE).alias("kept"))


def of_documents(docs: DataFrame, *own: Column) -> DataFrame:
    """Rows for identify(), and columns `own`: the source is the host, and the part after its last dot the suffix.

    lang is a label, so it fits the text model; nothing is declared.
    """
    source = F.col("source").cast("string")
    return docs.select(F.col("doc_id").alias("id"), *(own or ("doc_id",)), text_or_empty().alias("text"), F.col("lang").alias("label"), F.lit(None).cast("string").alias("declared"), source.alias("host"), F.when(source.contains("."), F.substring_index(source, ".", -1)).alias("suffix"))


def of_pages(pages: DataFrame) -> DataFrame:
    """Rows for identify(): text without markup, declared language, host and address suffix of raw web pages."""
    html, url = F.coalesce("html", F.lit("")), F.col("url")
    text = F.regexp_replace(F.regexp_replace(html, r"(?is)<(script|style)\b.*?</\1\s*>", " "), r"<[^>]*>", " ")
    host = F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.\-]*://(?:[^/@]*@)?([^/:?#]+)", 1))
    declared = F.regexp_extract(html, r"(?i)<html\b[^>]*\blang\s*=\s*[\"']?([A-Za-z]+)", 1)
    return pages.select(F.col("page_id").alias("id"), "page_id", text.alias("text"), declared.alias("declared"), host.alias("host"), F.substring_index(host, ".", -1).alias("suffix"))
