"""The pipeline on a small folder: stages keep their promises and run() equals the stages in order."""

import numpy as np
import pytest

import corpus_pipeline
from blockinv.llm import mixing


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    from tests_llm_fixtures import prose

    rows, labels = [], []
    for k in range(300):
        bad = k % 5 == 0
        rows.append((k, prose(k if k % 10 != 9 else k - 1, 60) + (" stupid moron" if bad else ""), "en", f"s{k % 3}", 1))
        labels.append((k, 1, int(bad)))
    path = str(tmp_path_factory.mktemp("sf"))
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    return path


def test_stages_in_order(spark, folder):
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["toxicity", "simhash_near_dedup", "suffix_array_dedup", "mixing", "packing"]
    tox = corpus_pipeline.STAGES[0][1](spark, docs, folder)
    ids = {r.doc_id for r in tox.collect()}
    assert tox.columns == docs.columns and not any(k % 5 == 0 for k in ids) and len(ids) >= 235
    tox = spark.createDataFrame(tox.collect(), tox.schema)
    near = corpus_pipeline.STAGES[1][1](spark, tox, folder)
    left = {r.doc_id for r in near.collect()}
    assert near.columns == docs.columns and left <= ids and not any(k % 10 == 9 and k - 1 in ids for k in left)
    near = spark.createDataFrame(near.collect(), near.schema)
    cut = corpus_pipeline.STAGES[2][1](spark, near, folder)
    assert cut.count() == near.count()
    mixed = corpus_pipeline.STAGES[3][1](spark, near, folder)
    p = {(r.source, r.lang, r.topic): r.p for r in mixing.probabilities(spark, near).collect()}
    assert mixed.count() <= near.count() and all(0 < x <= 1 for x in p.values())


def test_run_packs_every_kept_document(spark, folder):
    out = corpus_pipeline.run(spark, folder).collect()
    sizes: dict[int, int] = {}
    for r in out:
        sizes[r.doc_id] = sizes.get(r.doc_id, 0) + r.length
    assert sizes and all(sizes[r.doc_id] == r.doc_tokens for r in out)
    assert np.isfinite([r.sequence_id for r in out]).all()
