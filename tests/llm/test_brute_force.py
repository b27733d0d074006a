"""Text operators against plain computations over all rows and all pairs."""

import random
from collections import Counter

import numpy as np

from tilegraph.llm import licenses, line_templates, quality_ranker, quality_rules


def split_words(text):
    out, word = [], ""
    for c in (text or "") + " ":
        if c.isascii() and not c.isalnum():
            out += [word] if word else []
            word = ""
        else:
            word += c.lower() if c.isascii() else c
    return out


def brute_licenses(text):
    words = split_words(text)
    at = {}
    for label, phrase in licenses.BASE.items():
        p = phrase.split()
        at[label] = [i for i in range(len(words)) if words[i : i + len(p)] == p]
    flat = f" {' '.join(words)} "
    found = {}
    for label, own, key in licenses.TEXTS:
        t = own.split()
        covers = [sum(0 <= d + j < len(words) and words[d + j] == w for j, w in enumerate(t)) / len(t) for d in range(-len(t), len(words))]
        best = max(covers, default=0)
        if best >= licenses.LEAST_COVER and f" {key} " in flat:
            found[label] = max(found.get(label, 0), best)
    every = [i for x in at.values() for i in x]
    base = sorted(k for k, x in at.items() if x)
    score = 1.0 if every else max(found.values(), default=0.0)
    return len(words), len(every), min(every, default=None), max(every, default=None), ",".join(base), ",".join(sorted({*base, *found})), round(score, 6)


def test_licenses(spark):
    rng = random.Random(11)
    filler = ["code", "license", "the", "mit", "cc", "by", "nc", "apache", "version", "2", "under", "gnu", "öl"]
    rows = [(0, None), (1, ""), (2, "..."), (3, "MIT")]
    for k in range(4, 160):
        parts = []
        for _ in range(rng.randint(0, 4)):
            words = rng.choice([*licenses.BASE.values(), *(t for _, t, _ in licenses.TEXTS)]).split()
            for _ in range(rng.randint(0, 4)):
                words[rng.randrange(len(words))] = rng.choice(filler)
            parts += [*words, *rng.choices(filler, k=rng.randint(0, 6))]
        rows.append((k, rng.choice([" ", ", ", "\n"]).join(parts).title() if k % 2 else "-".join(parts)))
    rows.append((160, " ".join(rng.choices(filler, k=30_000))))
    rows += [rows[20], (None, rows[21][1])]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    got = licenses.scan(frame, ["doc_id", "text"]).collect()
    assert len(got) == len(rows)
    for r in got:
        assert tuple(r)[2:] == brute_licenses(r["text"]), r["text"][:200]


def alike(a, b):
    lead = min(len(a), line_templates.DEPTH)
    same = sum(x == y for x, y in zip(a[lead:], b[lead:]))
    return 100 * same >= line_templates.SIMILAR * (len(a) - lead)


def brute_lines(rows):
    """doc_id -> text without recurring lines."""
    token = lambda w: line_templates.FIELD if any("0" <= c <= "9" for c in w) else w
    lines = [(k, [tuple(map(token, x.split())) for x in text.split("\n")]) for k, text in rows]
    leaves = {}
    for _, own in lines:
        for t in own:
            if len(t) >= line_templates.LEAST_TOKENS:
                leaves.setdefault((len(t), t[: line_templates.DEPTH]), set()).add(t)
    group = {}
    for leaf, variants in leaves.items():
        if len(variants) == 1:
            group[next(iter(variants))] = ("line", next(iter(variants)))
            continue
        template = tuple(max(Counter(t[i] for t in variants).items(), key=lambda x: (x[1], x[0]))[0] for i in range(leaf[0]))
        left = []
        for t in sorted(variants):
            if alike(t, template):
                group[t] = ("leaf", leaf)
            else:
                left.append(t)
        name = {t: t for t in left}
        for a in left:
            for b in left:
                if alike(a, b):
                    old, new = name[a], name[b]
                    name = {t: new if g == old else g for t, g in name.items()}
        group |= {t: ("family", leaf, name[t]) for t in left}
    keeper = {}
    for k, own in lines:
        for t in own:
            if t in group:
                keeper[group[t]] = min(k, keeper.get(group[t], k))
    out = {}
    for (k, own), (_, text) in zip(lines, rows):
        out[k] = "\n".join(x for t, x in zip(own, text.split("\n")) if t not in group or keeper[group[t]] == k)
    return out


def test_line_templates(spark):
    rng = random.Random(12)
    leads = ["one two three four", "at the gate of"]
    rows = []
    for k in range(120):
        own = []
        for _ in range(rng.randint(1, 5)):
            n = rng.randint(0, 9)
            family = rng.choice("abc")
            tail = [rng.choice([family, family, family, family, "x", "y", "7z"]) + str(i).translate(str.maketrans("0123456789", "qwertyuiop")) for i in range(n)]
            own.append(f"{rng.choice(leads)} {' '.join(tail)}".strip())
        own.append(rng.choice(["", "short", "two words", "number 5 of 9"]))
        rows.append((k, "\n".join(own)))
    got = {r["doc_id"]: r["text"] for r in line_templates.without_recurring(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_lines(rows)


def test_long_lines_and_clashing_columns(spark):
    long = " ".join(f"w{c}" * 3 for c in "abcdefghij") * 3000
    rows = [(1, f"{long}\nfirst has this one", "a", 1), (2, f"second has that one\n{long}", "b", 2), (2, f"second has that one\n{long}", "b", 2)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, leaf string, line long")
    got = sorted(map(tuple, line_templates.without_recurring(frame).select("doc_id", "text", "leaf", "line").collect()))
    assert got == [(1, rows[0][1], "a", 1), (2, "second has that one", "b", 2), (2, "second has that one", "b", 2)]


def test_rule_distances(spark):
    """Class distances and verdicts of judge() from its own counts, by plain arithmetic."""
    import math

    rng = random.Random(13)
    rows = [(k, " ".join("".join(rng.choice("abcdefgh" if k % 4 else "AB12#$") for _ in range(rng.randint(2, 7))) for _ in range(rng.randint(5, 150))), rng.choice(["en", "de"])) for k in range(60)]
    got = {r["doc_id"]: r for r in quality_rules.judge(spark.createDataFrame(rows, "doc_id long, text string, lang string"), ["doc_id"]).collect()}
    kinds = lambda t: [sum(c.islower() for c in t), sum(c.isupper() for c in t), sum(c.isdigit() for c in t), 0, sum(c in "#$" for c in t), t.count(" ")]
    share = {k: [x / len(t) for x in kinds(t)] for k, t, _ in rows}
    for lang in ("en", "de"):
        long = [share[k] for k, t, own in rows if own == lang and len(t.split()) >= quality_rules.GUARD_CLASS]
        if not long:
            continue
        mean = [sum(x) / len(long) for x in zip(*long)]
        for k, _, own in rows:
            if own == lang and got[k]["class_distance"] is not None:
                p = share[k]
                parts = [a * math.log2(2 * a / (a + b)) for a, b in [*zip(p, mean), *zip(mean, p)] if a > 0]
                assert abs(got[k]["class_distance"] - math.sqrt(max(sum(parts) / 2, 0))) < 1e-5
    assert any(r["class_distance"] is not None for r in got.values())


def test_scores_from_the_weights(spark):
    """Scores are a monotone map of the features' weighted sum, so their order is the ranking's."""
    rng = random.Random(14)
    rows = [(k, " ".join(rng.choice(["word", "two", "LOUD!!", "a|b|c", "12"]) for _ in range(rng.randint(1, 60)))) for k in range(120)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(k, int("LOUD" not in t)) for k, t in rows], "doc_id long, quality int")
    weights, at, slope = quality_ranker.fit(docs, labels)
    x = {r["doc_id"]: r["x"] for r in quality_ranker.features(docs, ["doc_id"]).collect()}
    got = {r["doc_id"]: r for r in quality_ranker.score(docs, labels, ["doc_id"]).collect()}
    import math

    for k, own in x.items():
        raw = sum(a * b for a, b in zip(own, weights))
        expected = 1 / (1 + math.exp(-(math.log(0.7 / 0.3) + slope * (raw - at))))
        assert abs(got[k]["score"] - expected) < 1e-8 and got[k]["predicted"] == int(got[k]["score"] >= 0.7)


def test_weights_come_from_every_labelled_row(spark, monkeypatch):
    """More rows than the 20,000 that a sample once held: weights of all pairs, quantiles of all rows."""
    n = 21_000
    docs = spark.range(n).selectExpr("id AS doc_id", "CASE WHEN id % 3 = 0 THEN concat('A! b', id % 7, ' ', repeat('x', int(id % 11))) ELSE concat('word and ', repeat('a ', int(id % 5)), id % 4, '!') END AS text")
    labels = spark.range(n).selectExpr("id AS doc_id", "int((id % 3 > 0) != (id % 10 = 0)) AS quality")
    monkeypatch.setattr(quality_ranker, "held_out", lambda c: c < 0)
    weights, at, slope = quality_ranker.fit(docs, labels)
    got = quality_ranker.features(docs, ["doc_id"]).join(labels, "doc_id").groupBy("x", "quality").count().collect()
    x, y, many = np.array([r["x"] for r in got]), np.array([r["quality"] for r in got]), np.array([r["count"] for r in got])
    d, own = x[y == 1][:, None, :] - x[y == 0][None, :, :], (many[y == 1][:, None] * many[y == 0][None, :])[:, :, None]
    p = 1 / (1 + np.exp((d * weights).sum(2)))[:, :, None]
    gradient = -(own * d * p).sum((0, 1)) / own.sum() + 1e-3 * np.array(weights)
    assert np.abs(gradient).max() < 2e-4 and many.sum() == n
    scores = np.repeat((x * weights).sum(1), many)
    assert abs(at - np.quantile(scores, (many[y == 0].sum() / n), method="midpoint")) < 1e-9
    kinds = np.repeat(y, many)
    assert abs(6 / slope - np.median(scores[kinds == 1]) + np.median(scores[kinds == 0])) < 1e-9
