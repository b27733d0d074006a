"""Near-duplicate groups by MinHash with tensored banding.

A document's set holds its distinct shingles of five words. Two small collections of `groups`
bands each, of `width` minhashes, stand in for groups x groups tables: a table key joins a band
of the one collection with a band of the other, so 2 x groups x width minhashes do the work of
groups x groups x 2 x width. Bands that only one set has cannot make a common key, so they go
before the keys are formed. Texts with equal sets count as one class throughout.

Classes that share table keys, directly or through others, make a block. A block is verified on full
sets, shingled anew from whole texts, inside one task: rare shingles that two sets have in
common name the candidates (an exact prefix filter: two sets alike enough share one of the rarest
quarter of either), and only links between classes that no link joins yet leave the task, so
a block gives fewer links than it has members and no pairs are shuffled. With 24 bands of 3 a pair of
similarity 0.75 shares no key with probability 4e-6.

Bounds: a task holds UNIT shingles (and one set at least). A block beyond that is cut into stripes, each
with the block's most central class, so that its near copies meet there; then only the classes outside
the block's largest group are held against all stripes, a pair of stripes to a task. Rows carry band
keys, never signatures of other rows; components are joins, written to the shared folder.

Null or wordless text: an empty set, linked with nothing. Fewer than five words: the whole
sequence is the one shingle. Repeated rows are one class, and each has its result. A null id takes
part through its text; a group's component_id is the smallest id in it that isn't null, and a row is kept
if its id is that one (two nulls count as equal). Empty table: empty result. Other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilegraph.llm.common import arrow_batches, components, drop, join_bounded, materialise, text_or_empty

SHINGLE, GROUPS, WIDTH = 5, 24, 3
PERCENT = 75
SETS = "doc_id long, text_hash long, n_shingles long, set_hash binary, bands array<long>"
LINKS = "a long, b long"
#: Shingles that one task hashes or compares at a time.
MANY, UNIT = 4_000_000, 4_000_000


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def shingle_set(text: str, factors: np.ndarray) -> np.ndarray:
    """Sorted distinct hashes of a text's shingles."""
    words = text.encode().lower().split()  # bytes: only A-Z change, only ASCII white space separates
    if not words:
        return np.zeros(0, dtype=np.uint64)
    w = np.fromiter(map(xxhash.xxh3_64_intdigest, words), dtype=np.uint64, count=len(words))
    if len(w) < SHINGLE:
        return mixed((w * factors[: len(w)]).sum(keepdims=True) + factors[SHINGLE:] * np.uint64(len(w)))
    n = len(w) - SHINGLE + 1
    s = w[:n] * factors[0]
    for k in range(1, SHINGLE):
        s += w[k : k + n] * factors[k]
    return np.unique(mixed(s))


def random_factors() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    draw = np.random.default_rng(41)
    odd = lambda n, bits, kind: draw.integers(0, 2**bits, n, dtype=kind) | kind(1)
    n = 2 * GROUPS * WIDTH
    return odd(SHINGLE + 1, 64, np.uint64), odd(n, 32, np.uint32), draw.integers(0, 2**32, n, dtype=np.uint32)


def band_keys(sets: list[np.ndarray], times: np.ndarray, seeds: np.ndarray) -> np.ndarray:
    """A row of 2 x GROUPS keys for each (not empty) set."""
    joined = np.concatenate(sets)
    short = (joined >> np.uint64(32)).astype(np.uint32)
    starts = np.concatenate([[0], np.cumsum([len(s) for s in sets])[:-1]]).astype(np.int64)
    least = np.empty((len(sets), len(times)), dtype=np.uint32)
    for k, (a, b) in enumerate(zip(times, seeds)):
        least[:, k] = np.minimum.reduceat((short ^ b) * a, starts)
    keys = np.zeros((len(sets), 2 * GROUPS), dtype=np.uint64)
    for k in range(WIDTH):
        keys = mixed(keys * np.uint64(0x9E3779B97F4A7C15) + least[:, k::WIDTH].astype(np.uint64) + np.arange(1, 2 * GROUPS + 1, dtype=np.uint64))
    return keys.view(np.int64)


def known_texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).withColumn("text_hash", F.xxhash64("text"))


def sets_of(docs: DataFrame) -> DataFrame:
    """SETS of each row: hash of its text, size and hash of its set, its band keys (two collections in one array)."""
    arrow_batches(docs.sparkSession)
    factors, times, seeds = random_factors()

    def make(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            sets = [shingle_set(t, factors) for t in batch["text"]]
            bands: list = [None] * len(sets)
            some, held = [], 0
            for k, s in enumerate([*sets, None]):
                if s is None or held > MANY:
                    if some:
                        for i, row in zip(some, band_keys([sets[i] for i in some], times, seeds)):
                            bands[i] = row
                    some, held = [], 0
                if s is not None and len(s):
                    some.append(k)
                    held += len(s)
            yield pd.DataFrame({"doc_id": batch["doc_id"].astype("Int64"), "text_hash": batch["text_hash"], "n_shingles": [len(s) for s in sets], "set_hash": [xxhash.xxh3_128_digest(s.tobytes()) for s in sets], "bands": bands})

    return known_texts(docs).mapInPandas(make, SETS)


def shared_bands(classes: DataFrame) -> DataFrame:
    """cid, size, a and b (its band keys of either collection that other classes have too), weight (how many times they do)."""
    halves = classes.select("cid", "size", F.posexplode("bands").alias("at", "key")).withColumn("key", F.xxhash64("at", "key")).withColumn("second", F.col("at") >= GROUPS).drop("at")
    shared = halves.groupBy("key").count().filter("count > 1")
    mine = lambda which: F.collect_list(F.when(F.col("second") == which, F.col("key")))
    both = halves.join(shared, "key").groupBy("cid").agg(F.first("size").alias("size"), mine(False).alias("a"), mine(True).alias("b"), F.sum("count").alias("weight"))
    return both.filter((F.size("a") > 0) & (F.size("b") > 0))


def key_links(both: DataFrame) -> DataFrame:
    """Links (a, b) that join the classes of each table key.

    The smallest class of a key leads it; a class joins the smallest of its leaders, and so do its other leaders,
    so that a class with hundreds of keys doesn't give as many links.
    """
    keys = both.select("cid", F.explode("a").alias("a"), "b").select("cid", "a", F.explode("b").alias("b")).select("cid", F.xxhash64("a", "b").alias("bucket"))
    first = keys.groupBy("bucket").agg(F.min("cid").alias("leader"), F.max("cid").alias("other")).filter("leader < other").drop("other")
    leaders = keys.join(first, "bucket").groupBy("cid").agg(F.collect_set("leader").alias("leaders"))
    return leaders.select(F.explode(F.array_union("leaders", F.array("cid"))).alias("a"), F.array_min("leaders").alias("b")).filter("a <> b").distinct()


class Sets:
    """Sets of one task, their shingles numbered so that rare ones come first."""

    def __init__(self, sets: list[np.ndarray], percent: int):
        self.percent, self.sizes = percent, np.array([len(s) for s in sets])
        self.ends = np.cumsum(self.sizes)
        self.starts = self.ends - self.sizes
        owner = np.repeat(np.arange(len(sets), dtype=np.int32), self.sizes)
        _, number, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
        rank = np.empty(len(count), dtype=np.int64)
        rank[np.argsort(count, kind="stable")] = np.arange(len(count))
        shingles = rank[number]
        order = np.lexsort((shingles, owner))
        self.shingles = shingles[order]
        self.mark = np.zeros(len(count), dtype=bool)
        # a set's prefix: so many of its rarest shingles that sets alike enough have one in common
        self.behind = -(-percent * self.sizes // 100) - 1
        prefix = np.arange(len(owner)) < np.repeat(self.ends - self.behind, self.sizes)
        often = (np.sort(count) > 1)[self.shingles]
        keep = prefix & often
        self.own, self.of = self.shingles[keep], owner[keep]
        self.own_at = np.searchsorted(self.of, np.arange(len(sets) + 1))
        by = np.argsort(self.own, kind="stable")
        self.posted = self.of[by]
        self.post_at = np.searchsorted(self.own[by], np.arange(len(count) + 1))

    def alike(self, x: int, others: np.ndarray) -> np.ndarray:
        """Those of the others that are alike enough to x."""
        n, m = self.sizes[x], self.sizes[others]
        others = others[100 * np.minimum(n, m) >= self.percent * np.maximum(n, m)]
        if not len(others):
            return others
        own = self.shingles[self.starts[x] : self.ends[x]]
        self.mark[own] = True
        hits = self.mark[np.concatenate([self.shingles[self.starts[k] : self.ends[k]] for k in others])]
        common = np.add.reduceat(hits, np.concatenate([[0], np.cumsum(self.sizes[others])[:-1]]), dtype=np.int64)
        self.mark[own] = False
        return others[100 * common >= self.percent * (n + self.sizes[others] - common)]

    def candidates(self, x: int) -> np.ndarray:
        """Sets whose prefix has enough in common with x's: what is common lies in both prefixes or behind the shorter-reaching one."""
        posts = [self.posted[self.post_at[s] : self.post_at[s + 1]] for s in self.own[self.own_at[x] : self.own_at[x + 1]]]
        if not posts:
            return np.zeros(0, dtype=np.int64)
        common = np.bincount(np.concatenate(posts), minlength=len(self.sizes))
        found = np.flatnonzero(common)
        most = common[found] + np.maximum(self.behind[x], self.behind[found])
        return found[100 * most >= self.percent * (self.sizes[x] + self.sizes[found] - most)]


def spanning_links(sets: list[np.ndarray], percent: int, group: np.ndarray | None = None, probes: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Links between sets (none empty) that join all that are alike enough, none within what is joined already.

    Without probes: among all sets, the first one being the most central. With them (places): only
    between those and the others; group: numbers, equal for sets that links elsewhere join.
    """
    n = len(sets)
    if n < 2:
        return []
    if n == 2:
        common = len(np.intersect1d(*sets, assume_unique=True))
        return [(0, 1)] if 100 * common >= percent * (len(sets[0]) + len(sets[1]) - common) and (group is None or group[0] != group[1]) else []
    all_of = Sets(sets, percent)
    group = np.arange(n) if group is None else group.copy()
    done = np.zeros(n, dtype=bool)
    out = []

    def join(x: int, others: np.ndarray) -> None:
        for y in others:
            if group[x] != group[y]:
                group[group == group[y]] = group[x]
                out.append((x, int(y)))

    if probes is None:
        join(0, all_of.alike(0, np.arange(1, n)))
        probes = np.flatnonzero(group != group[0])
    else:
        done[probes] = True
    for x in probes:
        if group[x] != group[0] or done[x]:
            found = all_of.candidates(x)
            join(int(x), all_of.alike(x, found[(group[found] != group[x]) & ~done[found]]))
            done[x] = True
    return out


def starred(links: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Links that join the same ids, each to the smallest that it is joined to: the rounds that follow are few."""
    root: dict[int, int] = {}

    def find(x: int) -> int:
        while (up := root.setdefault(x, x)) != x:
            root[x] = x = root[up]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return [(x, find(x)) for x in list(root) if find(x) != x]


def verified(units: DataFrame, percent: int) -> DataFrame:
    """LINKS inside the units. Rows: block, i, j (a unit's name), weight, cid, label (of what is joined elsewhere), probe, text."""
    factors = random_factors()[0]

    def links(cids: list[int], labels: list[int], probe: list[bool], texts: list[str], all_pairs: bool) -> list[tuple[int, int]]:
        if not all_pairs and not any(probe):
            return []
        first: dict[tuple[int, bool], int] = {}
        for k, key in enumerate(zip(cids, probe)):
            first.setdefault(key, k)  # repeated rows have one text
        at = list(first.values())
        probes = [k for k, x in enumerate(at) if probe[x]]
        group = np.unique([labels[x] for x in at], return_inverse=True)[1]
        made = spanning_links([shingle_set(texts[x], factors) for x in at], percent, group, np.array(probes) if probes else None)
        return starred([(cids[at[x]], cids[at[y]]) for x, y in made])

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        name, held = [0, 0, 0], ([], [], [], [])
        for batch in batches:
            out: list[tuple[int, int]] = []
            for *unit, cid, label, probe, text in zip(batch["block"], batch["i"], batch["j"], batch["cid"], batch["label"], batch["probe"], batch["text"]):
                if unit != name:
                    out += links(*held, name[2] < 0)
                    name, held = unit, ([], [], [], [])
                for kept, x in zip(held, (cid, label, probe, text)):
                    kept.append(x)
            yield pd.DataFrame(out, columns=["a", "b"], dtype="int64")
        yield pd.DataFrame(links(*held, name[2] < 0), columns=["a", "b"], dtype="int64")

    dealt = units.repartition("block", "i", "j").sortWithinPartitions("block", "i", "j", F.desc("weight"), "cid")
    return dealt.select("block", "i", "j", "cid", "label", "probe", "text").mapInPandas(run, LINKS)


def stripe(of: str) -> Column:
    return F.pmod(F.xxhash64("cid"), F.col(of)).cast("int")


def up_to(of: str) -> Column:
    return F.sequence(F.lit(0), F.col(of) - 1)


def links_of(docs: DataFrame, classes: DataFrame, percent: int, unit: int) -> DataFrame:
    """LINKS that join all classes alike enough that share a table key."""
    both = materialise(shared_bands(classes), "bands")
    blocks = components(key_links(both))
    members = both.select("cid", "size", "weight").join(blocks.select("cid", F.col("label").alias("block")), "cid")
    members = materialise(members.join(classes.select("cid", "any"), "cid"), "members")
    drop(both)
    stripes = members.groupBy("block").agg(F.ceil(F.sum("size") / unit).cast("int").alias("q"), F.max_by("cid", F.struct("weight", "cid")).alias("central"))
    cut = materialise(stripes.filter("q > 1"), "cut")
    known = join_bounded(members, cut, ["block"], "left").withColumn("q", F.coalesce("q", F.lit(1)))

    def linked(units: DataFrame) -> DataFrame:
        """units: any, a row's doc_id and text_hash, in place of a text; i and j, arrays."""
        keyed = units.withColumns({"doc_id": F.coalesce(F.col("any.doc_id"), F.lit(0)), "none": F.col("any.doc_id").isNull(), "text_hash": F.col("any.text_hash")}).drop("any")
        texts = known_texts(docs).withColumns({"none": F.col("doc_id").isNull(), "doc_id": F.coalesce("doc_id", F.lit(0))})
        keyed = materialise(keyed, "units")
        met = join_bounded(texts, keyed, ["doc_id", "none", "text_hash"], "inner")
        out = materialise(verified(met.withColumn("i", F.explode("i")).withColumn("j", F.explode("j")), percent), "links")
        drop(keyed)
        return out

    here = F.when(F.col("cid") == F.col("central"), up_to("q")).otherwise(F.array(stripe("q")))
    links = linked(known.select("block", "any", "cid", "weight", here.alias("i"), F.array(F.lit(-1)).alias("j"), F.col("cid").alias("label"), F.lit(False).alias("probe")))
    if not cut.isEmpty():
        at = members.join(cut.select("block", "q"), "block").join(components(links), "cid", "left").withColumn("label", F.coalesce("label", "cid"))
        at = materialise(at, "joined")
        largest = at.groupBy("block", "label").count().groupBy("block").agg(F.max_by("label", F.struct("count", "label")).alias("largest"))
        outside = at.join(largest, "block").filter("label <> largest").drop("largest")
        p = materialise(outside.groupBy("block").agg(F.ceil(F.sum("size") / unit).cast("int").alias("p")), "outside")
        probes = outside.join(p, "block").select("block", "any", "cid", "weight", "label", F.lit(True).alias("probe"), F.array(stripe("p")).alias("i"), up_to("q").alias("j"))
        others = at.join(p, "block").select("block", "any", "cid", "weight", "label", F.lit(False).alias("probe"), up_to("p").alias("i"), F.array(stripe("q")).alias("j"))
        links = links.unionByName(linked(probes.unionByName(others)))
        drop(at)
        drop(p)
    drop(members)
    drop(cut)
    return links


def near_duplicates(docs: DataFrame, percent: int = PERCENT, unit: int = UNIT) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for each row of docs."""
    rows = materialise(sets_of(docs), "sets")
    one = rows.filter("n_shingles > 0").groupBy("set_hash").agg(F.min("doc_id").alias("least"), F.first("bands").alias("bands"), F.first("n_shingles").alias("size"), F.min(F.struct("doc_id", "text_hash")).alias("any"))
    classes = materialise(one.withColumn("cid", F.monotonically_increasing_id()), "classes")
    labels = components(links_of(docs, classes, percent, unit))
    joined = labels.join(classes.select("cid", "least"), "cid")
    groups = joined.groupBy("label").agg(F.min("least").alias("group_least"))
    groups = materialise(joined.select("cid", "label").join(groups, "label"), "groups")
    found = classes.select("set_hash", "cid", "least").join(groups, "cid", "left").select("set_hash", F.when(F.col("label").isNull(), F.col("least")).otherwise(F.col("group_least")).alias("_component"))
    out = rows.select("doc_id", "n_shingles", "set_hash").join(found, "set_hash", "left")
    component = F.when(F.col("n_shingles") > 0, F.col("_component")).otherwise(F.col("doc_id"))
    told = out.select("doc_id", "n_shingles", component.alias("component_id"), F.col("doc_id").eqNullSafe(component).alias("kept"))
    told = materialise(told, "verdicts")  # a few numbers a row, so that the sets can go
    for table in (rows, classes, groups):
        drop(table)
    return told
