"""Quality rules: repetition counts, and divergence from references of each language.

A document's characters fall into classes and its words into the common words of its
declared language and the rest. Both histograms are compared, by Jensen-Shannon distance
(base 2, so from 0 to 1), with references that one grouped aggregation makes from all
documents of that language. Short documents are not judged by distance.

Main path: DataFrame functions only. The counts of each document are written once and
read twice (references, then distances); only they are shuffled, never texts.

Nulls: a null text has no words and fails; a null language counts as "und", which has
character references but no common words. Empty table: empty result. Repeated rows each
get their own result. Other columns of the input are left alone and not read.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import SPACE, join_bounded, length_of_class, materialise, text_or_empty, words_of

WINDOW = 5
MIN_WORDS = 10
MAX_REPEAT_PERCENT = 20
#: Least words, and the distance allowed from there on: the shares of a short text scatter
#: more. Documents below the first step are not held against the references.
CLASS_LIMITS = ((20, 0.40), (60, 0.27), (100, 0.21), (200, 0.168), (400, 0.16))
COMMON_LIMITS = ((60, 0.30), (100, 0.285), (200, 0.25), (400, 0.24))
GUARD_CLASS, GUARD_COMMON = CLASS_LIMITS[0][0], COMMON_LIMITS[0][0]

#: Frequent words of each language.
COMMON = {
    "en": ["the", "of", "and", "to", "in", "a", "is", "that", "it", "for", "as", "with"],
    "de": ["der", "die", "und", "in", "den", "von", "zu", "das", "mit", "sich", "des", "ist"],
    "fr": ["de", "la", "le", "et", "les", "des", "en", "un", "du", "une", "que", "est"],
    "es": ["de", "la", "que", "el", "en", "y", "a", "los", "del", "se", "las", "por"],
}
SLOTS = 12
LONGEST = max(len(x) for words in COMMON.values() for x in words)
CLASSES = ("letter", "upper", "digit", "mark", "symbol", "space")


def with_repeated_window_words(df: DataFrame) -> DataFrame:
    """Adds n_repeat_words: words inside windows that occur twice or more. _hashes: one for each window start.

    Only texts with an equal pair go on. Sorting (hash, start) brings equal windows together;
    each start whose hash equals a neighbour's counts, and then covers at most WINDOW words up
    to the next such start.
    """
    df = df.withColumn("_pairs", F.when(F.size(F.array_distinct("_hashes")) < F.size("_hashes"), F.sort_array(F.transform("_hashes", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    pairs = F.col("_pairs")
    equal = lambda x, i, step: F.coalesce(F.get(pairs, i + step)["h"] == x["h"], F.lit(False))
    df = df.withColumn("_starts", F.sort_array(F.transform(F.filter(pairs, lambda x, i: equal(x, i, -1) | equal(x, i, 1)), lambda x: x["i"])))
    starts = F.col("_starts")
    covered = F.transform(starts, lambda s, i: F.least(F.coalesce(F.get(starts, i + 1) - s, F.lit(WINDOW)), F.lit(WINDOW)).cast("long"))
    return df.withColumn("n_repeat_words", F.coalesce(F.aggregate(covered, F.lit(0).cast("long"), lambda acc, x: acc + x), F.lit(0).cast("long")))


def base_counts(docs: DataFrame, keep: list[str]) -> DataFrame:
    """Columns `keep`, and the counts that the rules use."""
    text = F.col("_text")
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    df = docs.select(*keep, F.coalesce(F.col("lang"), F.lit("und")).alias("_lang"), text_or_empty().alias("_text"))
    df = df.withColumns({"_words": words_of(text), "_rest": F.regexp_replace(text, r"[a-zß-öø-ÿ\x20\x09-\x0D]+", "")})
    w, rest = F.col("_words"), F.col("_rest")
    hashes = F.slice(F.transform(w, lambda x, i: F.xxhash64(x, *(F.get(w, i + k) for k in range(1, WINDOW)))), F.lit(1), F.greatest(F.size(w) - (WINDOW - 1), F.lit(0)))
    known = F.create_map(*(x for lang, ws in COMMON.items() for x in (F.lit(lang), F.array(*map(F.lit, ws)))))
    df = df.withColumns({"_hashes": hashes, "_lines": lines, "_list": F.coalesce(known[F.col("_lang")], F.array().cast("array<string>"))})
    common = F.col("_list")
    df = df.withColumn("_small", F.transform(F.filter(w, lambda x: (F.length(x) <= LONGEST) & F.array_contains(common, F.lower(x))), lambda x: F.lower(x)))
    df = with_repeated_window_words(df)
    df = df.withColumns(
        {
            "_n_chars": F.length(text).cast("long"),
            "n_words": F.size("_words").cast("long"),
            "word_chars": F.length(F.array_join(w, "")).cast("long"),
            "n_symbols": length_of_class(rest, "[^#*$%&|<>]+"),
            "n_dup_lines": (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long"),
            "_upper": length_of_class(rest, r"[^A-ZÀ-ÖØ-Þ]+"),
            "_digit": length_of_class(rest, "[^0-9]+"),
            "_mark": length_of_class(rest, r"[^!\"'(),.:;?\-]+"),
            "_other_symbol": length_of_class(rest, r"[^+/=@\[\]\\^_`{}~]+"),
        }
    )
    df = df.withColumn("_space", F.col("_n_chars") - F.col("word_chars"))
    df = df.withColumn("_symbol", F.col("n_symbols") + F.col("_other_symbol"))
    df = df.withColumn("_letter", F.col("_n_chars") - F.col("_upper") - F.col("_digit") - F.col("_mark") - F.col("_symbol") - F.col("_space"))
    counts = [(F.size("_small") - F.size(F.array_remove("_small", F.coalesce(F.get("_list", F.lit(k)), F.lit(""))))).cast("long").alias(f"_c{k}") for k in range(SLOTS)]
    return df.select(*keep, "_lang", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "_n_chars", *(f"_{c}" for c in CLASSES), *counts)


def jensen_shannon(p: Column, q: Column) -> Column:
    """Distance of two distributions, arrays of shares: square root of the divergence in bits."""

    def part(a: Column, m: Column) -> Column:
        return F.when(a > 0, a * F.log2(a / m)).otherwise(F.lit(0.0))

    terms = F.zip_with(p, q, lambda a, b: part(a, (a + b) / 2) + part(b, (a + b) / 2))
    return F.sqrt(F.greatest(F.aggregate(terms, F.lit(0.0), lambda x, y: x + y) / 2, F.lit(0.0)))


def limit_of(steps: tuple[tuple[int, float], ...]) -> Column:
    """The limit of the last step whose length a document reaches; null for the shortest documents."""
    out = F.lit(None).cast("double")
    for least, limit in steps:
        out = F.when(F.col("n_words") >= least, F.lit(limit)).otherwise(out)
    return out


def references(counts: DataFrame) -> DataFrame:
    """One row for each language: mean share of each class and word over its longer documents.

    Every document weighs the same, so that one very long document doesn't set the reference.
    """
    long_enough = F.col("n_words") >= GUARD_CLASS
    shares = [F.avg(F.when(long_enough, F.col(f"_{c}") / F.col("_n_chars"))).alias(f"_r_{c}") for c in CLASSES]
    words = [F.avg(F.when(F.col("n_words") >= GUARD_COMMON, F.col(f"_c{k}") / F.col("n_words"))).alias(f"_r_c{k}") for k in range(SLOTS)]
    return counts.groupBy("_lang").agg(*shares, *words)


def judge(docs: DataFrame, keep: list[str]) -> DataFrame:
    """Columns `keep`, the counts, both distances, base_failed and kept for each row of docs."""
    counts = materialise(base_counts(docs, keep), "rules")
    refs = references(counts)
    df = join_bounded(counts, refs, ["_lang"], "left")
    array = lambda names, total: F.array(*((F.col(x) / F.col(total) if total else F.coalesce(x, F.lit(0.0))) for x in names))
    with_rest = lambda x: F.concat(x, F.array(F.greatest(F.lit(0.0), 1 - F.aggregate(x, F.lit(0.0), lambda a, b: a + b))))
    slots = [f"c{k}" for k in range(SLOTS)]
    df = df.withColumns({"_p": array((f"_{c}" for c in CLASSES), "_n_chars"), "_q": array((f"_r_{c}" for c in CLASSES), None), "_pw": with_rest(array((f"_{c}" for c in slots), "n_words")), "_qw": with_rest(array((f"_r_{c}" for c in slots), None))})
    df = df.withColumns({"_class_limit": F.when(F.col("_r_letter").isNotNull(), limit_of(CLASS_LIMITS)), "_common_limit": F.when(F.col("_r_c0").isNotNull() & F.col("_lang").isin(*COMMON), limit_of(COMMON_LIMITS))})
    df = df.withColumns({"class_distance": F.when(F.col("_class_limit").isNotNull(), F.round(jensen_shannon(F.col("_p"), F.col("_q")), 6)), "common_distance": F.when(F.col("_common_limit").isNotNull(), F.round(jensen_shannon(F.col("_pw"), F.col("_qw")), 6))})
    df = df.withColumn("base_failed", (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words")))
    far = F.coalesce(F.col("class_distance") > F.col("_class_limit"), F.lit(False)) | F.coalesce(F.col("common_distance") > F.col("_common_limit"), F.lit(False))
    df = df.withColumn("kept", ~F.col("base_failed") & ~far)
    return df.select(*keep, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "class_distance", "common_distance")
