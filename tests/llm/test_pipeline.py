import pytest

import corpus_pipeline
from overlapcount.llm.queries import LANGUAGES, queries

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages_chain_over_the_tables(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = docs.count()
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
        n = docs.count()
        assert 0 < n <= kept, name
        assert docs.columns[:5] == COLUMNS and (name == "mix" or docs.columns == COLUMNS)
        kept = n
    assert corpus_pipeline.run(spark, sf).count() == kept


@pytest.mark.parametrize("rows", [[], [(None, None, None, None, None), (1, "", None, "a", 0), (1, "", None, "a", 0), (2, "one two", "en", None, 7)]])
def test_stages_take_odd_and_empty_tables(spark, tmp_path, rows):
    d = str(tmp_path)
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(1, None)], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    out = corpus_pipeline.run(spark, d).collect()
    assert len(out) <= len(rows)


def test_every_operator_is_registered():
    names = list(queries())
    assert [sum(n.startswith(f"op{i}_") for n in names) for i in range(1, 11)] == [1] * 10 and "pipeline" in names


def test_registered_mix_reaches_its_weights(spark):
    out = queries()["op10_mixing"](spark, "/root/testdata/sf0.01").collect()
    tokens = {}
    for r in out:
        tokens[r.lang] = tokens.get(r.lang, 0) + r.copies * r.n_tokens
    got = {lang: tokens.get(lang, 0) / sum(tokens.values()) for _, lang in LANGUAGES}
    print(got)
    assert max(r.copies for r in out) == 2
    assert all(abs(got[lang] - w) < 0.01 for (_, lang), w in LANGUAGES.items())
