"""Quality scores by Bradley-Terry ranking.

Documents of label 1 should beat documents of label 0: the mean logistic loss on the difference of
their features, over every pair of a labelled row of either kind, gives the weights, with no
intercept. The score that a document needs is a quantile of all labelled rows' scores, at the
share of label 0; scores are mapped to 0..1 so that 0.7 lies on it.

Every labelled row that isn't held out takes part. A Newton step needs rows by their score only: rows of
a bin of 1 / BINS are summed in one aggregation, in whole numbers (features times UNIT) so that order doesn't
matter, and bins meet bins on the driver, each at its mean score. Quantiles are values of the rows themselves.
Features come from the text alone, in built-in functions, and are made and written once.

Null text: as empty. Empty texts get a score like any other. Rows of labels with a null label
are not used; without rows of both labels all weights are 0 and every score is 0.7. Repeated
rows each get a result. Empty table: empty result. Other columns are not read.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import drop, join_bounded, materialise, text_or_empty

PREDICT = 0.7
BINS, UNIT = 32, 1 << 16
#: Most values that a search for a quantile collects.
MOST_VALUES = 10_000


def feature_columns(text: Column) -> dict[str, Column]:
    """Shares between 0 and 1, so that no feature grows with the length of a text."""
    n = F.greatest(F.length(text), F.lit(1))
    count = lambda others: F.length(F.regexp_replace(F.col("_rest"), others, ""))
    words = F.greatest(F.size("_words"), F.lit(1))
    adjacent = F.size(F.filter("_words", lambda w, i: F.get("_words", i - 1) == w))
    capped = lambda x, most: F.least(x / n, F.lit(most)) / most
    return {
        "symbols": capped(count("[^#*$%&<>@^~=+_|]+"), 0.1),
        "bars": capped(count("[^|]+"), 0.05),
        "bangs": capped(count("[^!?]+"), 0.1),
        "upper": capped(count("[^A-ZÀ-ÖØ-Þ]+"), 0.3),
        "digits": capped(count("[^0-9]+"), 0.3),
        "stops": capped(count("[^.]+"), 0.05),
        "adjacent": F.least(adjacent / words, F.lit(0.5)) * 2,
        "distinct": F.least(F.size(F.array_distinct("_words")) / F.least(words, F.lit(60)), F.lit(1.0)),
        "word_length": F.least(F.length(text) / words, F.lit(20.0)) / 20,
        "line_length": F.least(F.log10(F.length(text) / F.size(F.split(text, "\n")) + 1), F.lit(4.0)) / 4,
    }


def features(docs: DataFrame, keep: list[str]) -> DataFrame:
    """Columns `keep`, and x: the features as an array."""
    df = docs.select(*keep, text_or_empty().alias("_text"))
    df = df.withColumns({"_rest": F.regexp_replace("_text", r"[a-zß-öø-ÿ\x20\x09-\x0D]+", ""), "_words": F.array_remove(F.split("_text", r"[\x20\x09-\x0D]+"), "")})
    return df.select(*keep, F.array(*(x.cast("double") for x in feature_columns(F.col("_text")).values())).alias("x"))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def newton_step(good: tuple, bad: tuple, w: np.ndarray, ridge: float) -> np.ndarray:
    """Step that lowers the mean loss over all pairs. good, bad: numbers, sums and sums of products of the rows of each bin."""
    (n, s, m), (k, t, v) = good, bad
    p = 1 / (1 + np.exp(np.clip((s / n[:, None] * w).sum(1)[:, None] - (t / k[:, None] * w).sum(1)[None, :], -40, 40)))
    q, pairs, weigh = p * (1 - p), n.sum() * k.sum(), lambda a, x: (a.reshape(-1, *[1] * (x.ndim - 1)) * x).sum(0)
    gradient = (weigh((p * n[:, None]).sum(0), t) - weigh((p * k[None, :]).sum(1), s)) / pairs + ridge * w
    met = (q[:, :, None] * t[None, :, :]).sum(1)
    cross = (s[:, :, None] * met[:, None, :]).sum(0)
    hessian = (weigh((q * k[None, :]).sum(1), m) + weigh((q * n[:, None]).sum(0), v) - cross - cross.T) / pairs + ridge * np.eye(len(w))
    return np.linalg.solve(hessian, gradient)


def weighted(weights: list[float]) -> Column:
    return sum((F.get("x", F.lit(k)) * w for k, w in enumerate(weights)), F.lit(0.0))


def bradley_terry(rows: DataFrame, size: int, ridge: float = 1e-3, rounds: int = 25) -> list[float]:
    """Weights that minimise the mean logistic loss over all pairs of rows (_quality, x) of either kind, by Newton steps."""
    w = np.zeros(size)
    whole = F.transform("x", lambda x: F.round(x * UNIT).cast("long"))
    upper = [(a, b) for a in range(size) for b in range(a, size)]
    at = lambda k: F.get("_whole", F.lit(k))
    sums = [F.sum(at(a)) for a in range(size)] + [F.sum(at(a) * at(b)) for a, b in upper]
    for _ in range(rounds):
        bins = rows.select("_quality", F.floor(weighted(w.tolist()) * BINS).alias("_bin"), whole.alias("_whole")).groupBy("_quality", "_bin")
        got = sorted(map(tuple, bins.agg(F.count(F.lit(1)), *sums).collect()))  # a row for each bin
        told = []
        for quality in (1, 0):
            table = np.array([r[2:] for r in got if r[0] == quality], dtype=float)
            products = np.zeros((len(table), size, size))
            for c, (a, b) in enumerate(upper):
                products[:, a, b] = products[:, b, a] = table[:, 1 + size + c] / UNIT / UNIT
            told.append((table[:, 0], table[:, 1 : 1 + size] / UNIT, products))
        step = newton_step(*told, w, ridge)
        w -= step
        if np.abs(step).max() < 1e-3:
            break
    return w.tolist()


def in_order(values: DataFrame, k: int) -> float:
    """The value (column v) at place k, from 0, of all values in order."""
    before = 0
    while True:
        n, low, high = values.agg(F.count("v"), F.min("v"), F.max("v")).first()
        if low == high:
            return low
        if n <= MOST_VALUES:
            return sorted(r["v"] for r in values.collect())[k - before]
        part = F.least(F.floor((F.col("v") - low) / (high - low) * 1024), F.lit(1023))
        for r in values.groupBy(part.alias("part")).agg(F.count("v").alias("n"), F.min("v").alias("low"), F.max("v").alias("high")).orderBy("part").collect():  # 1,024 rows at most
            if k - before < r["n"]:
                values = values.filter(F.col("v").between(r["low"], r["high"]))
                break
            before += r["n"]


def between(values: DataFrame, place: float) -> float:
    """The middle of the two values next to a place."""
    low, high = math.floor(place), math.ceil(place)
    first = in_order(values, low)
    return first if low == high else (first + in_order(values, high)) / 2


def fit(docs: DataFrame, labels: DataFrame) -> tuple[list[float], float, float]:
    """Weights, the score to reach (a quantile of all labelled rows), and the slope of the map to 0..1."""
    return fit_features(features(docs.select("doc_id", "text"), ["doc_id"]), labels)


def fit_features(made: DataFrame, labels: DataFrame) -> tuple[list[float], float, float]:
    """fit() of rows with doc_id and x."""
    size = len(feature_columns(F.lit("")))
    known = labels.select(F.col("doc_id").alias("_id"), F.col("quality").alias("_quality")).filter(F.col("_quality").isin(0, 1) & F.col("_id").isNotNull() & ~held_out(F.col("_id")))
    told = known.groupBy("_id").agg(F.min("_quality").alias("_quality"), F.max("_quality").alias("_other")).filter("_quality = _other").drop("_other")  # contradicting labels tell nothing
    told = materialise(told, "labels")
    rows = materialise(join_bounded(made.select(F.col("doc_id").alias("_id"), "x"), told, ["_id"], "inner").select("_quality", "x"), "labelled")
    drop(told)
    n = {r["_quality"]: r["count"] for r in rows.groupBy("_quality").count().collect()}
    if len(n) < 2:
        drop(rows)
        return [0.0] * size, 0.0, 1.0
    weights = bradley_terry(rows, size)
    scores = materialise(rows.select("_quality", weighted(weights).alias("v")), "scores")
    drop(rows)
    at = between(scores, n[0] / (n[0] + n[1]) * (n[0] + n[1] - 1))
    above, below = (between(scores.filter(F.col("_quality") == k), (n[k] - 1) / 2) for k in (1, 0))
    drop(scores)
    return weights, at, 6.0 / max(above - below, 1e-6)


def score(docs: DataFrame, labels: DataFrame, keep: list[str]) -> DataFrame:
    """Columns `keep`, held_out, score (0 to 1) and predicted for each row of docs."""
    names = [c for c in ("doc_id",) if c not in keep]
    made = materialise(features(docs, [*keep, *names]), "features")
    weights, at, slope = fit_features(made, labels)
    logit = F.lit(math.log(PREDICT / (1 - PREDICT))) + slope * (weighted(weights) - at)
    df = made.withColumn("score", F.round(1 / (1 + F.exp(-logit)), 9))
    return df.select(*keep, held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= PREDICT).cast("int").alias("predicted"))


def above_quantile(scored: DataFrame, share: float) -> DataFrame:
    """Rows whose score reaches the quantile at `share` over all rows (approximate, 1 in 10,000)."""
    at = scored.select(F.percentile_approx("score", share, 10_000)).first()[0]
    return scored.filter(F.col("score") >= F.lit(at)) if at is not None else scored
