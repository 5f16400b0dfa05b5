"""The corpus pipeline, stage by stage, and over odd rows."""

import pytest
from pyspark.sql import functions as F
from test_operators import DOCS, ROWS, words

corpus_pipeline = pytest.importorskip("corpus_pipeline")


@pytest.fixture(scope="module")
def sf_dir(spark, tmp_path_factory):
    at = tmp_path_factory.mktemp("tables")
    clean = [(100 + i, words(150, 1000 + i, 5000), "en", f"s{i % 3}", 1) for i in range(40)]
    leaks = [(200, words(80, 7, 5000) + " " + words(40, 77, 5000), "en", "s1", 1)]
    copies = [(300 + i, words(200, 8, 5000) + (f" extra{i}" if i else ""), "en", "s2", 1) for i in range(4)]
    shared = [(400 + i, words(90, 20 + i, 5000) + " " + words(70, 9, 5000) + " " + words(90, 30 + i, 5000), "en", "s0", 1) for i in range(3)]
    spark.createDataFrame(ROWS + clean + leaks + copies + shared, DOCS).write.parquet(f"{at}/documents.parquet")
    spark.createDataFrame([(1, words(40, 77, 5000))], "item_id long, text string").write.parquet(f"{at}/benchmark.parquet")
    return str(at)


@pytest.fixture(scope="module")
def kept(spark, sf_dir):
    docs, out = spark.read.parquet(f"{sf_dir}/documents.parquet"), []
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        nxt = stage(spark, docs, sf_dir)
        if i < len(corpus_pipeline.STAGES) - 1:
            assert nxt.columns == docs.columns and nxt.dtypes == docs.dtypes
        nxt.write.parquet(f"{sf_dir}/out{i}")
        docs = spark.read.parquet(f"{sf_dir}/out{i}")
        out.append({r.doc_id: r.text for r in docs.collect()})
    return out


def test_language_stage_drops_what_has_no_language(kept):
    assert not {1, 2, 3, 11} & set(kept[0]) and {100, 200, 300, 400} <= set(kept[0])


def test_one_near_copy_stays(kept):
    assert {i for i in kept[1] if i and 300 <= i < 310} == {300} and set(range(100, 140)) <= set(kept[1])


def test_shared_passages_stay_once(kept):
    passage = words(70, 9, 5000)
    assert [passage in kept[2][i] for i in (400, 401, 402)] == [True, False, False]
    assert all(kept[2][i] == kept[1][i] for i in range(100, 140))


def test_leaks_go_and_clean_documents_stay(kept):
    assert 200 not in kept[3] and set(range(100, 140)) <= set(kept[3])


def test_mixing_samples(kept):
    assert kept[4] and set(kept[4]) <= set(kept[3])


def test_whole_run(spark, sf_dir, kept):
    assert {r.doc_id for r in corpus_pipeline.run(spark, sf_dir).collect()} == set(kept[4])


def test_rows_without_id_are_judged_by_their_text(spark, sf_dir):
    one, two = words(120, 501, 5000), words(120, 502, 5000)
    docs = spark.createDataFrame([(None, one, "en", "s", 1), (None, one, "en", "s", 1), (None, two, "en", "s", 1), (600, words(120, 503, 5000), "en", "s", 1), (None, words(60, 504, 5000) + " " + words(40, 77, 5000), "en", "s", 1)], DOCS)
    near = dict(corpus_pipeline.STAGES)["minhash near-duplicates"](spark, docs, sf_dir)
    assert sorted(r.text for r in near.collect()) == sorted({r.text for r in docs.collect()})
    clean = dict(corpus_pipeline.STAGES)["benchmark decontamination"](spark, near, sf_dir)
    assert {r.text for r in clean.collect()} == {one, two, words(120, 503, 5000)}
    both = spark.createDataFrame([(None, one, "en", "s", 1), (1, one + " more", "en", "s", 1)], DOCS)
    cut = {r.doc_id: r.text for r in dict(corpus_pipeline.STAGES)["suffix-array dedup"](spark, both, sf_dir).collect()}
    assert cut[1] == one + " more" and one not in cut.get(None, "")


def test_unrelated_rows_without_an_id_of_their_own_all_stay(spark, sf_dir):
    texts = [words(120, 700 + i, 5000) for i in range(5)]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in zip((None, None, None, 5, 5), texts)], DOCS).withColumn("row_doc", F.lit("mine"))
    for _, stage in corpus_pipeline.STAGES[:4]:
        assert sorted((r.text, r.row_doc) for r in stage(spark, docs, sf_dir).collect()) == sorted((t, "mine") for t in texts)
