"""Line dedup by a log-template tree.

Every line is a sequence of tokens; tokens with a digit become a wildcard. The tree has a fixed
depth: the first level is the number of tokens, the next ones the leading tokens, and a leaf holds
the lines that agree on those. In a leaf with several different lines, the most frequent token at
each place makes the leaf's template; lines that agree with it in SIMILAR per cent of the places behind the
leading tokens belong to it, the differing places being variable fields. The lines left over form further
families: lines as SIMILAR to each other, directly or through others. Two such lines differ in few of the open places, so
of as many spans and one more they have one in common at least: only lines with a common span are compared,
and of those each with a few (1, 2, 4 ...) at a time until no span holds lines of two families that weren't.
A template with lines in two documents or more recurs: its lines stay in the document with the
smallest id and are dropped from the others. Lines of fewer than LEAST_TOKENS tokens stay.

Main path: DataFrame functions only. Lines travel as hashes, texts of lines only for leaves that
hold several. Counts are aggregated before they are shuffled, so a line that a third of all
documents have costs one row for each task.

Null text: stays null, without lines. Empty text: one empty line. Rows with equal doc_id count as
one document (and should hold one text). A null id: its lines are not compared. Repeats
inside one document alone stay. Empty table: empty result. Other columns are passed on by
without_recurring(), which may have any names but those that begin with "_".
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tilegraph.llm.common import SPACE, components, drop, join_bounded, materialise

DEPTH, LEAST_TOKENS, SIMILAR = 4, 3, 70
FIELD = "<*>"


def tokens_of(line: Column) -> Column:
    """Tokens of a line, those with a digit made a wildcard."""
    masked = F.when(line.rlike("[0-9]"), F.regexp_replace(line, r"[^\x20\x09-\x0D0-9]*+[0-9][^\x20\x09-\x0D]*+", FIELD)).otherwise(line)
    return F.array_remove(F.split(masked, SPACE), "")


def plain_lines(docs: DataFrame) -> DataFrame:
    return docs.filter(F.col("doc_id").isNotNull()).select(F.col("doc_id").alias("_id"), F.posexplode(F.split("text", "\n")).alias("_at", "_line"))


def hashed(lines: DataFrame) -> DataFrame:
    """Adds tokens, _n (how many), and leaf and line (hashes), to rows with _line."""
    rows = lines.withColumn("tokens", tokens_of(F.col("_line"))).drop("_line")
    return rows.withColumns({"_n": F.size("tokens"), "leaf": F.xxhash64(F.size("tokens"), F.slice("tokens", 1, DEPTH)), "line": F.xxhash64(F.lit(11), "tokens")})


def alike(a: Column, b: Column) -> Column:
    """Whether two lines of a leaf agree in SIMILAR of the places that the tree leaves open."""
    same = F.size(F.filter(F.zip_with(a, b, lambda x, y: x == y), lambda x: x))
    return same - lead_of(a) >= F.size(a) - lead_of(a) - most_differing(a)


def lead_of(tokens: Column) -> Column:
    return F.least(F.size(tokens), F.lit(DEPTH))  # equal by the tree alone


def most_differing(tokens: Column) -> Column:
    return F.floor((100 - SIMILAR) * (F.size(tokens) - lead_of(tokens)) / 100).cast("int")


def families(lines: DataFrame) -> DataFrame:
    """Rows (line, template) of those of the lines (leaf, line, tokens) that are alike to others; template: the family's smallest line."""
    t = F.col("tokens")
    open_places, spans = F.size(t) - lead_of(t), most_differing(t) + 1
    edge = lambda k: F.floor(k * open_places / spans).cast("int")
    keys = F.transform(F.sequence(F.lit(0), spans - 1), lambda k: F.xxhash64("leaf", k, F.slice(t, lead_of(t) + 1 + edge(k), edge(k + 1) - edge(k))))
    keyed = lines.select("line", F.explode(keys).alias("key"))
    left = materialise(keyed.join(keyed.groupBy("key").count().filter("count > 1").select("key"), "key", "left_semi"), "spans")
    mine = lines.select(F.col("line").alias("a"), F.col("tokens").alias("x"))
    other = lines.select(F.col("line").alias("b"), F.col("tokens").alias("y"))
    links, labels, most = None, None, 1
    while True:
        at = left if labels is None else left.join(labels.withColumnRenamed("cid", "line"), "line", "left")
        at = at.withColumn("label", F.col("line") if labels is None else F.coalesce("label", "line"))
        several = at.groupBy("key").agg(F.min("label").alias("p"), F.max("label").alias("q")).filter("p < q").select("key")
        at = materialise(at.join(several, "key", "left_semi"), "open")
        if at.isEmpty():
            return labels.select(F.col("cid").alias("line"), F.col("label").alias("template")) if labels is not None else lines.limit(0).select("line", F.col("line").alias("template"))
        place = F.row_number().over(Window.partitionBy("key").orderBy("line"))
        first = materialise(at.withColumn("place", place).filter(F.col("place") <= most).select("key", F.col("line").alias("b"), F.col("label").alias("label_b")), "first")
        pairs = at.join(first, "key").filter("label <> label_b").select(F.col("line").alias("a"), "b").distinct()
        new = materialise(pairs.join(mine, "a").join(other, "b").filter(alike(F.col("x"), F.col("y"))).select("a", "b"), "links")
        links = new if links is None else links.unionByName(new)
        labels, most = components(links), 2 * most
        drop(left)
        left = materialise(at.join(first.select("key", F.col("b").alias("line")), ["key", "line"], "left_anti").select("key", "line"), "spans")
        drop(at)
        drop(first)


def merged(docs: DataFrame, seen: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Rows (leaf, line, template) of lines that share a template with others, leaves with several lines only; and the table they are read from."""
    crowded = seen.groupBy("leaf").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("leaf")
    places = materialise(seen.join(crowded, "leaf", "left_semi").select(F.col("first").alias("_id"), F.col("at").alias("_at")).distinct(), "places")
    variants = hashed(join_bounded(plain_lines(docs), places, ["_id", "_at"], "left_semi"))
    variants = materialise(variants.groupBy("leaf", "line").agg(F.first("tokens").alias("tokens")), "variants")
    drop(places)
    counts = variants.select("leaf", F.posexplode("tokens").alias("i", "token")).groupBy("leaf", "i", "token").count()
    common = counts.groupBy("leaf", "i").agg(F.max_by("token", F.struct("count", "token")).alias("token"))
    template = common.groupBy("leaf").agg(F.transform(F.sort_array(F.collect_list(F.struct("i", "token"))), lambda x: x["token"]).alias("template"))
    judged = materialise(variants.join(template, "leaf").withColumn("agrees", alike(F.col("tokens"), F.col("template"))).drop("template"), "judged")
    drop(variants)
    others = judged.filter("NOT agrees")
    found = families(others).join(others.select("line", "leaf"), "line").select("leaf", "line", "template")
    return judged.filter("agrees").select("leaf", "line", F.col("leaf").alias("template")).unionByName(found), judged


def recurring(docs: DataFrame) -> DataFrame:
    """Rows (_id, _places): where each document's lines to drop are; written, the tables on the way are gone."""
    table = materialise(hashed(plain_lines(docs)).drop("tokens"), "lines")  # behind the table, or tokens would be made twice
    lines = table.filter(F.col("_n") >= LEAST_TOKENS)
    seen = materialise(lines.groupBy("leaf", "line").agg(F.min("_id").alias("first"), F.max("_id").alias("last"), F.min_by("_at", "_id").alias("at")), "seen")
    own, judged = merged(docs, seen)
    own = own.withColumn("general", F.lit(True))
    known = seen.join(own, ["leaf", "line"], "left").withColumn("template", F.coalesce("template", "line")).withColumn("general", F.coalesce("general", F.lit(False)))
    spread = known.groupBy("leaf", "general", "template").agg(F.min("first").alias("keeper"), F.max("last").alias("other")).filter("keeper < other").drop("other")
    again = materialise(known.join(spread, ["leaf", "general", "template"]).filter("last > keeper").select("leaf", "line", "keeper"), "recurring")
    found = join_bounded(lines, again, ["leaf", "line"], "inner").filter("_id > keeper")
    places = materialise(found.groupBy("_id").agg(F.collect_set("_at").alias("_places")), "places")
    for x in (table, seen, judged, again):
        drop(x)
    return places


def without_recurring(docs: DataFrame) -> DataFrame:
    """The rows of docs, their texts without recurring lines; adds _lines and _dropped (counts)."""
    places = recurring(docs)
    df = join_bounded(docs.withColumn("_id", F.col("doc_id")), places, ["_id"], "left")
    lines = F.split("text", "\n")
    df = df.withColumn("_all", lines)
    kept = F.array_except(F.sequence(F.lit(0), F.size("_all") - 1), F.col("_places"))
    new = F.when(F.col("_places").isNull(), F.col("text")).otherwise(F.array_join(F.transform(F.array_sort(kept), lambda i: F.get("_all", i)), "\n"))
    df = df.withColumns({"text": new, "_lines": F.greatest(F.size("_all"), F.lit(0)).cast("long"), "_dropped": F.coalesce(F.size("_places"), F.lit(0)).cast("long")})
    df = df.withColumn("_dropped", F.greatest(F.col("_dropped"), F.lit(0).cast("long")))
    return df.drop("_id", "_all", "_places")
