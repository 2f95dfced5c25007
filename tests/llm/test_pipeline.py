"""The pipeline's stages against plain versions, with missing and repeated ids."""

import corpus_pipeline as c
from relmine.llm import decontam

SCHEMA = "doc_id long, text string, n_chars long"


def test_the_join_keeps_one_row_of_each_group(spark):
    a, b = " ".join(f"a{i}" for i in range(60)), " ".join(f"b{i}" for i in range(60))
    rows = [(4, a), (2, a + " tail"), (9, a), (2, b), (None, b), (None, b), (5, "alone"), (None, None), (6, None), (6, None), (None, a[:50])]
    docs = spark.createDataFrame([(i, t, len(t or "")) for i, t in rows], SCHEMA)
    got = sorted(((r.doc_id, r.text) for r in c.keep_one_of_each(spark, docs, "").collect()), key=repr)
    assert got == sorted([(2, a + " tail"), (2, b), (5, "alone"), (None, None), (6, None), (None, a[:50])], key=repr)


def test_the_whole_pipeline_on_a_small_table(spark, tmp_path):
    good = [(i, " ".join(f"The {w}{i} and the word{i * 7} of it is in a place{w}." for w in range(14))) for i in range(1, 60)]
    item = " ".join(f"q{j}" for j in range(40))
    held = [(100, good[0][1] + " " + item), (None, good[1][1] + " the end " + item)]
    copies = [(200, good[2][1]), (None, good[2][1]), (3, good[2][1])]
    junk = [(300 + i, "$$$ %%% ### " * 40) for i in range(5)]
    rows = good + held + copies + junk + [(400, "The mail of the man is ann.b@mail.example.com and the day of it is in a year. " * 3)]
    spark.createDataFrame([(i, t, len(t)) for i, t in rows], SCHEMA).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    kept = c.keep_good(spark, docs, str(tmp_path))
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {i for i, _ in good + held + copies} | {400}
    clean = c.without_benchmark(spark, docs, str(tmp_path)).collect()
    assert {(r.doc_id, r.text) for r in clean} == {(i, t) for i, t in rows if decontam.lcs(item.split(), t.split()) < 24}
    new = {r.doc_id: r for r in c.with_surrogates(spark, docs, str(tmp_path)).collect()}
    assert "ann.b" not in new[400].text and new[400].n_chars == len(new[400].text) and new[5].text == good[4][1]
    out = c.run(spark, str(tmp_path)).collect()
    assert sorted(r.doc_id for r in out) == [*range(1, 60), 400]
