"""Text operators do the whole job: nothing is lost to a fixed number of lookups, groups or classes."""

import random

from tilegraph.llm import language_id, licenses, line_templates


def test_every_license_of_a_file_is_found(spark):
    by = {}
    for label, text, _ in licenses.TEXTS:
        by.setdefault(label, text)
    mit = licenses.TEXTS[1][1]
    rare = " ".join(sorted(licenses.vocabulary(), reverse=True))
    cases = [
        (f"{by['bsd-3']} x {by['gpl-3']}", "bsd-3,gpl-3"),
        (f"{mit} x {by['gpl-3']}", "gpl-3,mit"),
        (" x ".join(by[k] for k in ("bsd-3", "gpl-3", "lgpl-3")), "bsd-3,gpl-3,lgpl-3"),
        (" x ".join(text for _, text, _ in licenses.TEXTS), ",".join(sorted(by))),
        (f"{rare} {by['unlicense']} {rare}", "unlicense"),
    ]
    # every text with as many other words as it may have, as far as its key phrase allows
    rng = random.Random(3)
    for label, text, key in licenses.TEXTS:
        words, at = text.split(), text.split(key)[0].split()
        free = [k for k in range(len(words)) if not len(at) <= k < len(at) + len(key.split())]
        most = max(k for k in range(len(words) + 1) if (len(words) - k) / len(words) >= licenses.LEAST_COVER)
        for k in rng.sample(free, min(most, len(free))):
            words[k] = "qq"
        cases.append((f"{rare} {' '.join(words)} {rare}", label))
    rows = spark.createDataFrame([(k, text) for k, (text, _) in enumerate(cases)], "doc_id long, text string")
    got = {r["doc_id"]: r["labels"].split(",") for r in licenses.scan(rows, ["doc_id"]).collect()}
    for k, (_, labels) in enumerate(cases):
        assert set(labels.split(",")) <= set(got[k]) if k >= 4 else labels.split(",") == got[k], k


def test_other_languages_and_gibberish_are_rejected(spark):
    rng = random.Random(2)
    common = {"en": "the of and to that is".split(), "de": "der und nicht eine ist das".split(), "fr": "les des une dans est pour".split(), "es": "los que una como para del".split(), "it": "gli che nella sono della questo".split()}
    rows = [(k, " ".join(rng.choice(common[x]) for _ in range(60)), x, "h") for k, x in enumerate(list(common) * 40)]
    foreign = ["Wszyscy ludzie rodz\u0105 si\u0119 wolni i r\u00f3wni pod wzgl\u0119dem swej godno\u015bci i swych praw " * 4, "\u0412\u0441\u0435 \u043b\u044e\u0434\u0438 \u0440\u043e\u0436\u0434\u0430\u044e\u0442\u0441\u044f \u0441\u0432\u043e\u0431\u043e\u0434\u043d\u044b\u043c\u0438 " * 6, "\u4eba\u4eba\u751f\u800c\u81ea\u7531\u5728\u5c0a\u4e25\u548c\u6743\u5229\u4e0a\u4e00\u5f8b\u5e73\u7b49 " * 6, " ".join("".join(rng.choice("bcdfghjklmnpqrstvwxz") for _ in range(5)) for _ in range(60))]
    rows += [(900 + k, text, None, "h") for k, text in enumerate(foreign)]
    got = {r["doc_id"]: r for r in language_id.identify(language_id.of_documents(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")), ["doc_id"]).collect()}
    assert all(got[k]["language"] == x and got[k]["kept"] for k, _, x, _ in rows[:200])
    assert [(got[900 + k]["language"], got[900 + k]["kept"]) for k in range(len(foreign))] == [("other", False)] * len(foreign)


def test_every_family_of_a_leaf_recurs(spark):
    lead = "one two three four"
    families = [" ".join(f"{c}{x}" for x in "abcdefghij") for c in "pqr"]
    lines = [f"{lead} {text}" for text in families for _ in range(2)]
    changed = [line if k % 2 == 0 else line.rsplit(" ", 1)[0] + " other" for k, line in enumerate(lines)]
    alone = f"{lead} " + " ".join("s" + x for x in "abcdefghij")
    rows = [(k, f"own {'abcdefgh'[k]} words here\n{line}") for k, line in enumerate([*changed, alone])]
    got = {r["doc_id"]: r["_dropped"] for r in line_templates.without_recurring(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {0: 0, 1: 1, 2: 0, 3: 1, 4: 0, 5: 1, 6: 0}
