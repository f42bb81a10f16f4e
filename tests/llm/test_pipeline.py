"""Stages of the pipeline against plain versions, each on what the stage before kept."""

from collections import Counter

import corpus_pipeline
import sentencepiece
from pathplan.llm import pii, quality_gam, queries

from test_quality_mixing import plain_mix
from test_shingle_forest import brute as plain_links

SF = "/root/testdata/sf0.001"


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF)
        if name != "encode":
            assert [f.name for f in out.schema] == ["doc_id", "text", "lang", "source", "n_chars"]
        out.write.parquet(str(tmp_path / name))
        kept[name] = spark.read.parquet(str(tmp_path / name)).collect()
        docs = spark.read.parquet(str(tmp_path / name))

    raw = spark.read.parquet(f"{SF}/documents.parquet").collect()
    model = quality_gam.train(spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet"))
    import numpy as np

    good = {r.doc_id for r in raw if model.score(np.array([quality_gam.features(r.text or "")]))[0] >= 0.3}
    assert {r.doc_id for r in kept["quality"]} == good
    plain_links([(r.doc_id, r.text) for r in kept["quality"]])
    assert len(kept["near_duplicates"]) == plain_links.classes
    assert not any(n for *_, n in plain_links([(r.doc_id, r.text) for r in kept["near_duplicates"]]))
    assert {(r.doc_id, r.text) for r in kept["personal_data"]} == {(r.doc_id, pii.redact_text(r.text)) for r in kept["near_duplicates"]}
    _, taken = plain_mix([(r.doc_id, r.text, r.source) for r in kept["personal_data"]])
    want = Counter({int(i): t // n + (2 * (t % n) >= n) for i, n, t in taken if n})
    assert Counter(r.doc_id for r in kept["mix"]) == +want
    library = sentencepiece.SentencePieceProcessor(model_file=queries.model_path())
    text = {r.doc_id: r.text for r in kept["mix"]}
    assert len(kept["encode"]) == len(kept["mix"])
    for r in kept["encode"]:
        assert list(r.ids) == library.encode(text[r.doc_id], add_eos=True) and r.n_tokens == len(r.ids)


def test_run_and_empty_input(spark, tmp_path):
    assert corpus_pipeline.run(spark, SF).count() > 50
    (tmp_path / "e").mkdir()
    for name in ("documents", "labels"):
        spark.read.parquet(f"{SF}/{name}.parquet").limit(0).write.parquet(str(tmp_path / "e" / f"{name}.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path / "e")).count() == 0
