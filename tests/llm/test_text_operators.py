"""Text operators on small tables: nulls, empty and long texts, ties, repeated rows, clashing columns."""

import gzip
import hashlib
import random
import re
import zlib

import numpy as np
from tilegraph import _tokenizer_assets
import pytest

from tilegraph.llm import fingerprints, language_id, licenses, line_templates, near_dedup, packing, quality_ranker, quality_rules, sentencepiece_scan, warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, evidence string, kept string"


def prose(rng, n):
    return " ".join(rng.choice(["the", "of", "and", "a"]) if rng.random() < 0.3 else "".join(rng.choice("abcdefghilmnorstu") for _ in range(rng.randint(2, 8))) for _ in range(n))


def table():
    rng = random.Random(5)
    texts = [prose(rng, rng.randint(20, 120)) for _ in range(12)]
    words = texts[0].split()
    texts += [texts[0], " ".join([*words[:3], "changed", *words[4:]]), texts[1].upper()]
    texts += [None, "", " \n\t", "one", "x y z", "ab " * 400, "A line that many texts share here\n" + texts[2], "A line that many texts share here\n" + texts[3], "Released under the MIT License. cc-by NC\nApache License, Version 2", "é" * 50 + " ñandú " * 60, "\n".join([texts[4]] * 2)]
    rows = [(k, t, "en", "src", None, "own", "yes") for k, t in enumerate(texts)]
    return rows + [(0, texts[0], None, None, None, None, None), (None, texts[5], "xx", "a.fr", 1, None, None)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(table(), SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def test_rules_against_brute_force(docs, none):
    got = sorted(map(tuple, quality_rules.judge(docs, ["doc_id", "text"]).select("text", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed").collect()), key=str)
    expected = []
    for _, text, *_ in table():
        t = text or ""
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        windows = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
        inside = {k for i, x in enumerate(windows) if windows.count(x) > 1 for k in range(i, i + 5)}
        lines = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        expected.append((text, len(w), sum(map(len, w)), sum(t.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(inside), len(w) < 10 or 100 * len(inside) > 20 * len(w)))
    assert got == sorted(expected, key=str)
    assert quality_rules.judge(none, ["doc_id"]).count() == 0


def test_licenses(docs, none):
    got = {r["doc_id"]: r for r in licenses.scan(docs, ["doc_id"]).collect()}
    found = next(r for r in got.values() if r["n_base"])
    assert (found["n_base"], found["first_word"], found["last_word"], found["base_labels"], found["score"]) == (3, 1, 8, "apache-2,cc-by-nc,mit", 1.0)
    assert all(r["labels"] == "" and r["score"] == 0 for r in got.values() if r is not found)
    assert licenses.scan(none, ["doc_id"]).count() == 0


def brute_groups(rows):
    sets, ids = [], []
    for k, text, *_ in rows:
        w = (text or "").encode().lower().split()
        sets.append(frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else []))
        ids.append(k)
    group = list(range(len(rows)))
    for a in range(len(rows)):
        for b in range(a):
            if sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                old, new = group[a], group[b]
                group = [new if g == old else g for g in group]
    least = {g: min(ids[k] for k in range(len(rows)) if group[k] == g and ids[k] is not None) for g in set(group) if any(ids[k] is not None for k in range(len(rows)) if group[k] == g)}
    return sorted(((ids[k], len(sets[k]), least.get(group[k]) if sets[k] else ids[k]) for k in range(len(rows))), key=str)


def test_near_duplicates_against_brute_force(spark, docs, none):
    got = near_dedup.near_duplicates(docs).collect()
    assert sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in got), key=str) == brute_groups(table())
    assert near_dedup.near_duplicates(none).count() == 0


def near_copies():
    """Chains of near copies of one text, some too far from the others; a null id joins two texts."""
    rng = random.Random(8)
    words = prose(rng, 120).split()
    rows = []
    for k in range(60):
        w = list(words)
        for _ in range(rng.randint(0, 6)):
            w[rng.randrange(len(w))] = f"edit{rng.randrange(9)}"
        rows.append((k, " ".join(w)))
    far = [f"{c}{k}" for c in "pq" for k in range(40)]
    bridge = [(100, far), (None, [*far[:35], "x", "y", *far[37:]]), (101, [*far[:35], "x", "y", *far[37:72], "z", "v", *far[74:]])]
    return rows + [(k, " ".join(w)) for k, w in bridge] + [rows[3], (None, rows[4][1]), (None, None), (None, None)]


@pytest.mark.parametrize("unit", [near_dedup.UNIT, 700])
def test_chains_of_near_copies(spark, unit):
    """unit 700: the block is cut into stripes of six texts or so."""
    rows = near_copies()
    got = near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), unit=unit).collect()
    assert sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in got), key=str) == brute_groups(rows)
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)
    assert {r["component_id"] for r in got if r["doc_id"] in (100, 101)} == {100}


def test_spanning_links_join_what_is_alike():
    """Against all pairs: near copies of one text at all distances, in one call and as probes against the others."""
    rng = np.random.default_rng(3)
    base = rng.integers(0, 1 << 60, 80, dtype=np.uint64)
    sets = []
    for _ in range(150):
        own = base.copy()
        k = int(rng.integers(0, 30))
        own[rng.choice(80, k, replace=False)] = base[rng.integers(0, 80, k)] + rng.integers(1, 4, k).astype(np.uint64)
        sets.append(np.unique(own[: int(rng.integers(50, 81))]))

    def alike(a, b):
        common = len(np.intersect1d(a, b))
        return 100 * common >= 75 * (len(a) + len(b) - common)

    def groups(links, n):
        group = list(range(n))
        for a, b in links:
            old, new = group[a], group[b]
            group = [new if g == old else g for g in group]
        return [group.index(g) for g in group]

    n = len(sets)
    every = [(a, b) for a in range(n) for b in range(a) if alike(sets[a], sets[b])]
    made = near_dedup.spanning_links(sets, 75)
    assert set(map(tuple, map(sorted, made))) <= set(map(tuple, map(sorted, every))) and len(made) < n
    assert groups(made, n) == groups(every, n) and len(set(groups(every, n))) > 20
    probes = np.arange(0, n, 3)
    across = [(a, b) for a, b in every if (a % 3 == 0) != (b % 3 == 0)]
    assert groups(near_dedup.spanning_links(sets, 75, np.arange(n), probes), n) == groups(across, n)


def test_stars_join_the_same():
    rng = random.Random(1)
    for _ in range(50):
        links = [(rng.randrange(30), rng.randrange(30)) for _ in range(20)]
        least = {x: x for x in range(30)}
        for _ in range(30):
            for a, b in links:
                least[a] = least[b] = min(least[a], least[b])
        assert dict(near_dedup.starred(links)) == {x: y for x, y in least.items() if x != y}


def test_fingerprints(spark, docs, none):
    got = fingerprints.with_neighbours(docs).collect()
    order = sorted(table(), key=lambda r: (r[0] is not None, r[0], r[1] or ""))
    expected = []
    for k, (i, text, *_) in enumerate(order):
        t, after = text or "", order[(k + 1) % len(order)][1] or ""
        n = len(t) // 4
        expected.append((i, len(t), hashlib.sha256((t[: len(t) - n] + after[:n]).encode()).hexdigest()))
    assert sorted(((r["doc_id"], r["n_chars"], r["edited_sha256"]) for r in got), key=str) == sorted(expected, key=str)
    assert all(0 <= r["near_edited"] <= 1 and 0 <= r["near_next"] <= 1 for r in got)
    by_text = {}
    texts = {k: t or "" for k, t, *_ in table() if k is not None}
    for r in got:
        if r["doc_id"] is not None:
            by_text.setdefault(texts[r["doc_id"]], set()).add(r["fingerprint"])
    assert all(len(x) == 1 for x in by_text.values())
    assert fingerprints.with_neighbours(none).count() == 0
    alone = {r["doc_id"]: r["fingerprint"] for r in fingerprints.of_texts(docs.filter("doc_id > 0")).collect()}
    own = {r["doc_id"]: r["fingerprint"] for r in fingerprints.with_neighbours(docs).collect()}
    assert all(own[k] == x for k, x in alone.items())
    edge = spark.createDataFrame([(-(2**63), "the least id"), (None, "no id"), (5, "some id")], "doc_id long, text string")
    got = {r["doc_id"]: r["edited_sha256"] for r in fingerprints.with_neighbours(edge).collect()}
    assert got[None] == hashlib.sha256(b"no id"[:4] + b"t").hexdigest() and got[5] == hashlib.sha256(b"some id"[:6] + b"n").hexdigest()


def test_archives_round_trip(spark, tmp_path):
    hard = [(1, "u", "x\r\n\r\nWARC/1.1\r\nfoo"), (2, None, None), (3, "a b\r\nWARC/1.1", "\r\nWARC/1.1\r\n" * 3), (4, "u", "é" * 20000), (5, "u", "é" * 20000), (None, "u", "é" * 20000), (6, "z", ""), (7, "z", "WARC/1.1" * 5000), (4, "u", "é" * 20000)]
    warc.write_archives(spark.createDataFrame(hard, "page_id long, url string, html string"), f"file://{tmp_path}/w")
    got = warc.read_archives(spark, f"file://{tmp_path}/w").collect()
    expected = []
    for page, _, html in hard:
        data = (html or "").encode()
        keeper = min(p for p, _, h in hard if (h or "") == (html or "") and p is not None)
        expected.append((page, len(data), warc.digest_of(data), *(("response", None) if page == keeper else ("revisit", keeper))))
    assert sorted(((r["page_id"], r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in got), key=str) == sorted(expected, key=str)
    empty = spark.createDataFrame([], "page_id long, url string, html string")
    warc.write_archives(empty, f"file://{tmp_path}/e")
    assert warc.read_archives(spark, f"file://{tmp_path}/e").count() == 0


def test_damaged_archives_are_refused(spark, tmp_path):
    pages = spark.createDataFrame([(1, "u", "a page of text"), (2, "v", "words " * 30_000)], "page_id long, url string, html string")
    for k, (old, new) in enumerate(((b"a page of", b"a leaf of"), (b"WARC-Segment-Number: 2", b"WARC-Segment-Number: 3"), (b"words words", b"wards words"))):
        warc.write_archives(pages, f"file://{tmp_path}/w{k}", segment_bytes=20_000)
        for f in (tmp_path / f"w{k}").glob("*.gz"):
            (tmp_path / f"w{k}" / f".{f.name}.crc").unlink(missing_ok=True)
            f.write_bytes(gzip.compress(gzip.decompress(f.read_bytes()).replace(old, new, 1)))
        with pytest.raises(Exception, match="digest|segments are missing"):
            warc.read_archives(spark, f"file://{tmp_path}/w{k}").collect()


def test_chunked_framing():
    for data in (b"", b"a", b"WARC/1.1\r\n" * 5, bytes(range(256)) * 100):
        framed = warc.chunked(data, 100)
        assert warc.dechunked(framed) == data and warc.VERSION not in framed


def test_packing(docs, none):
    model = _tokenizer_assets.path("word_bpe_49k.json")
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(model)
    got = packing.pack(docs, model).collect()
    ids = [(k, np.array([*whole.encode(t or "", add_special_tokens=False).ids, 1], "<u4")) for k, t, *_ in table()]
    expected = [(k, a, len(x[a : a + 2048]), zlib.crc32(x[a : a + 2048].tobytes()), len(x)) for k, x in ids for a in range(0, len(x), 2048)]
    assert sorted((tuple(r)[:5] for r in got), key=str) == sorted(expected, key=str)
    for s in {r["sequence_id"] for r in got}:
        at = 0
        for r in sorted((r for r in got if r["sequence_id"] == s), key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 2048
    assert packing.pack(none, model).count() == 0
    lengths = {}
    for r in got:
        lengths[r["sequence_id"]] = lengths.get(r["sequence_id"], 0) + r["length"]
    padding = sum(0 if n & (n - 1) == 0 else 2048 - n for n in lengths.values())
    assert tuple(packing.summary(packing.pack(docs, model)).first()) == (len(lengths), sum(lengths.values()), padding)


def test_word_tokens_equal_the_tokenizers():
    words = packing.WordTokens(_tokenizer_assets.path("word_bpe_49k.json"))
    texts = ["it's o'clock don't a.b,c x<|endoftext|>y", "ΑΣ ΣΑΣ! ﬁ éa", "ÀÉ ßtraße Ünï-cöde 12,34 a1b2 \xa0x\xa0y\x85 q", "", "  ", "'ll we'll?!'s", "ªº² µm x≠y", "İ K", " \t\x1c\x0b a\x1cb"]
    assert [words.whole(t) for t in texts] == words.batch(texts)


def test_plan_holds_the_demand():
    rng = np.random.default_rng(0)
    for _ in range(5):
        demand = rng.integers(0, 9, 32)
        patterns, often = packing.plan(demand, 32)
        assert ((patterns * often[:, None]).sum(0) == demand).all() and (patterns @ np.arange(1, 33) <= 32).all()


@pytest.mark.parametrize("chunk", [7, 40, 300])
def test_scan_equals_the_library(chunk):
    p = sentencepiece_scan.Pieces(_tokenizer_assets.path("piece_bpe_32k.model"))
    for t in ["  hi\tthere\n\n x é一☃ ", "a  b   c", " ", "日本語のテキスト" * 20, "a" * 90, "x▁y ▁ z", "===----::::" * 9, prose(random.Random(1), 60)]:
        ids = p.model.encode(t)
        assert np.frombuffer(p.whole(t), "<u4").tolist() == ids and p.decode(np.array(ids, dtype=int)) == p.model.decode(ids)
        s, parts = "▁" + t.replace(" ", "▁"), []
        for i in range((len(s) - 1) // chunk + 1):
            low = max(0, i * chunk - p.longest)
            parts.append((s[low : low + chunk + 2 * p.longest], i * chunk - low, min((i + 1) * chunk, len(s)) - low))
        matrices = [p.transfer(*x) for x in parts]
        at = sentencepiece_scan.chosen_states(matrices)
        in_order = matrices[0]
        for m in matrices[1:]:
            in_order = sentencepiece_scan.maxplus(in_order, m)
        assert np.allclose(sentencepiece_scan.product(matrices), in_order)
        assert np.frombuffer(b"".join(p.trace(*x, i, j) for x, i, j in zip(parts, at, at[1:])), "<u4").tolist() == ids


def test_sentencepieces_of_rows(docs, none):
    model = _tokenizer_assets.path("piece_bpe_32k.model")
    library = sentencepiece_scan.Pieces(model).model
    got = sentencepiece_scan.encode(docs, model, chunk=64, segment=3)
    assert sorted(((r["doc_id"], list(r["ids"])) for r in got.collect()), key=str) == sorted(((k, library.encode(t or "")) for k, t, *_ in table()), key=str)
    back = {r["doc_id"]: r["text"] for r in sentencepiece_scan.decode(got, model).collect()}
    assert all(back[k] == library.decode(library.encode(t or "")) for k, t, *_ in table() if k is not None)
    assert sentencepiece_scan.encode(none, model).count() == 0


def test_recurring_lines_go(spark, none):
    rows = [(1, "Shared line of text\nown words of the first"), (2, "own words of the second\nShared line of text"), (3, "visit 12 of page 7 today\nalone here is this"), (4, "visit 9 of page 88 today\nso is this one"), (5, None), (6, ""), (7, "twice in here only\ntwice in here only"), (None, "Shared line of text")]
    got = {r["doc_id"]: r["text"] for r in line_templates.without_recurring(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: rows[0][1], 2: "own words of the second", 3: rows[2][1], 4: "so is this one", 5: None, 6: "", 7: rows[6][1], None: rows[7][1]}
    assert line_templates.without_recurring(none).count() == 0


def test_languages(spark, docs, none):
    rng = random.Random(2)
    common = {"en": "the of and to that is".split(), "de": "der und nicht eine ist das".split(), "fr": "les des une dans est pour".split(), "es": "los que una como para del".split()}
    rows = [(k, " ".join(rng.choice(common[x]) for _ in range(40)), x, "h", None, None, None) for k, x in enumerate(list(common) * 20)]
    rows += [(900, "der und nicht eine ist das der und nicht", "fr", "h", None, None, None), (901, None, None, None, None, None, None), (902, "?! 12", "en", "h", None, None, None)]
    got = {r["doc_id"]: r for r in language_id.identify(language_id.of_documents(spark.createDataFrame(rows, SCHEMA)), ["doc_id"]).collect()}
    assert all(got[k]["language"] == x and got[k]["kept"] for k, _, x, *_ in rows[:80])
    assert got[900]["language"] == "de"
    numbers = rows[:80] + [(910, "the of and to 25.102.19.31 +1 (208) 555-1177 4284896609045836", None, "h", None, None, None)]
    found = {r["doc_id"]: r for r in language_id.identify(language_id.of_documents(spark.createDataFrame(numbers, SCHEMA)), ["doc_id"]).collect()}
    assert found[910]["language"] == "en" and found[910]["kept"]
    assert (got[901]["language"], got[901]["kept"], got[902]["kept"]) == ("und", False, False)
    assert language_id.identify(language_id.of_documents(none), ["doc_id"]).count() == 0
    odd = spark.createDataFrame([(1, "http://a.example.de/x", '<html lang="de"><script>var the</script><p>der und nicht</p>'), (2, None, None)], "page_id long, url string, html string")
    found = {r["page_id"]: tuple(r) for r in language_id.of_pages(odd).select("page_id", "declared", "host", "suffix").collect()}
    assert found[1] == (1, "de", "a.example.de", "de")


def test_evidence_is_fused(spark):
    """Against a plain computation of every posterior: text, markup, suffix, and priors of host, suffix and all rows."""
    rng = random.Random(6)
    common = {"en": "the of and to that is".split(), "de": "der und nicht eine ist das".split()}
    labelled = spark.createDataFrame([(k, " ".join(rng.choice(common[x]) for _ in range(30)), x) for k, x in enumerate(["en", "de"] * 40)], "id long, text string, label string")
    rows = []
    for k in range(60):
        text = " ".join(rng.choice(common[rng.choice(["en", "de"])]) for _ in range(rng.randint(1, 4)))
        rows.append((k, text, rng.choice(["de", "en", "xx", None]), rng.choice(["a.de", "b.de", "c.com"]), rng.choice(["de", "uk", "com", None])))
    frame = spark.createDataFrame(rows, "id long, text string, declared string, host string, suffix string")
    got = {r["id"]: r for r in language_id.identify(frame, ["id"], labelled).collect()}
    known, model, floors, spreads = language_id.fit(labelled)
    own, guess = {}, {}
    for k, text, declared, host, suffix in rows:
        means, n = language_id.means_of([text.encode().lower()], model)
        score = means[0] * min(int(n[0]), language_id.STRENGTH)
        for i, lang in enumerate(known):
            for said, right in ((declared, language_id.RIGHT_DECLARED), (language_id.SUFFIXES.get(suffix), language_id.RIGHT_SUFFIX)):
                if said in known:
                    score[i] += np.log(right if said == lang else (1 - right) / (len(known) - 1))
        own[k] = score
        if (means[0] >= floors - language_id.MISS * spreads / np.sqrt(n[0])).any():
            guess[k] = known[int(np.argmax(score))]
    count = lambda keep: np.array([sum(guess.get(r[0]) == lang for r in rows if keep(r)) for lang in known], dtype=float)
    everywhere = (count(lambda r: True) + 1) / (len(guess) + len(known))
    for k, _, _, host, suffix in rows:
        if k not in guess:
            assert got[k]["language"] == "other" and not got[k]["kept"]
            continue
        of_suffix = count(lambda r: r[4] == suffix) + language_id.PRIOR_ROWS * everywhere
        n = count(lambda r: r[4] == suffix and r[3] == host)
        prior = (n + language_id.PRIOR_ROWS * of_suffix / of_suffix.sum()) / (n.sum() + language_id.PRIOR_ROWS)
        z = own[k] + np.log(prior)
        p = np.exp(z - z.max())
        assert got[k]["language"] == known[int(np.argmax(z))] and abs(got[k]["confidence"] - (p / p.sum()).max()) < 1e-4


def test_ranker(spark, none):
    rng = random.Random(4)
    rows = [(k, prose(rng, 50) if k % 3 else " ".join(w + "***" for w in prose(rng, 50).split()), None, None, None, None, None) for k in range(300)]
    rows += [(400, None, None, None, None, None, None), (401, "", None, None, None, None, None)]
    docs = spark.createDataFrame(rows, SCHEMA)
    labels = spark.createDataFrame([(k, int(k % 3 > 0)) for k in range(300)] + [(None, 1), (5, None)], "doc_id long, quality int")
    got = {r["doc_id"]: r for r in quality_ranker.score(docs, labels, ["doc_id"]).collect()}
    assert len(got) == 302
    assert sum(got[k]["predicted"] == int(k % 3 > 0) for k in range(300)) >= 297
    assert all(r["held_out"] == (zlib.crc32(str(k).encode()) % 4 == 2) and 0 <= r["score"] <= 1 for k, r in got.items())
    assert quality_ranker.score(none, labels, ["doc_id"]).count() == 0
    doubled = labels.unionByName(labels).unionByName(spark.createDataFrame([(k, int(k % 3 == 0)) for k in range(0, 300, 50)], "doc_id long, quality int"))
    clash = docs.selectExpr("*", "1 AS _quality", "2 AS _id", "3 AS x", "4 AS quality")
    again = {r["doc_id"]: r["predicted"] for r in quality_ranker.score(clash.unionByName(clash), doubled, ["doc_id"]).collect()}
    assert sum(again[k] == int(k % 3 > 0) for k in range(300)) >= 297
    scored = quality_ranker.score(docs, labels, ["doc_id"])
    assert abs(quality_ranker.above_quantile(scored, 0.25).count() - 0.75 * 302) <= 3
    assert quality_ranker.score(docs, labels.limit(0), ["doc_id"]).filter("score = 0.7 AND predicted = 1").count() == 302


def test_words_kept_by_a_worker_are_bounded_by_bytes(monkeypatch):
    words = packing.WordTokens(_tokenizer_assets.path("word_bpe_49k.json"))
    monkeypatch.setattr(packing, "MOST_CACHED", 100_000)
    texts = [" ".join(f"w{k * 50 + j}é" for j in range(50)) for k in range(200)]
    assert words.batch(texts) == [words.whole(t) for t in texts]
    assert sum(len(w) + len(ids) for w, ids in words.cache.items()) <= 100_000


def test_every_text_is_scanned(spark, monkeypatch):
    """Short texts, too, have their ids from matrices and best paths; the library encodes nothing."""
    p = sentencepiece_scan.Pieces(_tokenizer_assets.path("piece_bpe_32k.model"))
    texts = ["one line\nand  another", "x", prose(random.Random(5), 80), "\n\n a\n b \n", " lead", "日本\n語 ☃", "a" * 300 + " b"]
    expected, made = [p.model.encode(t) for t in texts], []

    class Silent:
        def encode(self, *_, **__):
            raise AssertionError("the library was asked")

    p.model = Silent()
    transfer = p.transfer
    monkeypatch.setattr(p, "transfer", lambda *x: made.append(x) or transfer(*x))
    assert [np.frombuffer(p.whole(t), "<u4").tolist() for t in texts] == expected and len(made) == len(texts)
    monkeypatch.setattr(sentencepiece_scan, "MOST_CACHED", 2_000)
    for t in texts:
        p.whole(t)
        assert sum(map(len, p.known)) <= 4_000
