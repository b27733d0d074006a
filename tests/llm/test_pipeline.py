"""Every stage of the pipeline on its own input, and the whole."""

import zlib

import numpy as np
from tilegraph import _tokenizer_assets

import corpus_pipeline
from test_text_operators import brute_groups
from tilegraph.llm import language_id, line_templates, quality_rules

SMALLEST = "/root/testdata/sf0.001"


def rows_of(df):
    return sorted(map(tuple, df.collect()), key=str)


def test_stages_on_the_table(spark, tmp_path):
    docs = spark.read.parquet(f"{SMALLEST}/documents.parquet")
    extra = docs.limit(3).selectExpr("cast(NULL AS bigint) AS doc_id", "text", "lang", "source", "n_chars")
    docs = docs.unionByName(extra).unionByName(docs.orderBy("doc_id").limit(5))
    stages = dict(corpus_pipeline.STAGES)
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SMALLEST)
        out.write.parquet(f"file://{tmp_path}/{name}")
        after = spark.read.parquet(f"file://{tmp_path}/{name}")
        seen[name] = (rows_of(docs), rows_of(after))
        if name != "packing":
            assert after.columns == docs.columns
        if name == "language_id":
            verdict = language_id.identify(language_id.of_documents(docs), ["doc_id"]).filter("kept").count()
            assert len(seen[name][1]) == verdict
        if name == "quality_rules":
            assert len(seen[name][1]) == quality_rules.judge(docs, ["doc_id"]).filter("kept").count()
        if name == "line_dedup":
            done = line_templates.without_recurring(docs).filter("NOT (_dropped > 0 AND _dropped >= _lines)")
            assert rows_of(after.select("doc_id", "text")) == rows_of(done.select("doc_id", "text"))
            assert after.filter("n_chars <> length(text)").isEmpty() or not docs.filter("n_chars <> length(text)").isEmpty()
        docs = after
    for name in ("language_id", "quality_rules", "near_dedup"):
        before, after = seen[name]
        assert {*after} <= {*before}
    before, after = seen["near_dedup"]
    numbered = [(k, r[1]) for k, r in enumerate(before)]
    groups = {}
    for k, n, group in brute_groups(numbered):
        groups.setdefault(group if n else ("none", k), []).append(before[k])
    assert sorted((min(g, key=lambda r: (r[0] is None, r[0])) for g in groups.values()), key=str) == after
    assert stages.keys() == {"language_id", "quality_rules", "line_dedup", "near_dedup", "packing"}
    from tokenizers import Tokenizer

    model = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    expected = []
    for doc, text, *_ in after:
        ids = np.array([*model.encode(text or "", add_special_tokens=False).ids, 1], "<u4")
        expected += [(doc, a, len(ids[a : a + 2048]), zlib.crc32(ids[a : a + 2048].tobytes()), len(ids)) for a in range(0, len(ids), 2048)]
    assert sorted((r[:5] for r in seen["packing"][1]), key=str) == sorted(expected, key=str)


def test_nulls_and_names(spark):
    text = "The first of the words in this line is here and that is all there is to say of it today"
    rows = [(None, text, None, None, None, "own"), (1, None, None, None, None, "own"), (2, "", "en", "s", 0, "own"), (3, text, "en", "s", len(text), None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, kept string")
    for _, stage in corpus_pipeline.STAGES[:4]:
        out = stage(spark, docs, SMALLEST)
        assert out.columns == docs.columns
        assert stage(spark, docs.limit(0), SMALLEST).count() == 0
    assert [r["doc_id"] for r in corpus_pipeline.near_duplicates(spark, docs.filter("doc_id IS NULL OR doc_id = 3"), SMALLEST).collect()] == [3]


def test_run_is_its_stages(spark):
    out = corpus_pipeline.run(spark, SMALLEST)
    assert out.columns == ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"] and out.count() > 0
