"""The stages one after another, each on what the one before kept."""

from spatial_bestmatch import _tokenizer_assets
from pyspark.sql import functions as F

import corpus_pipeline
from spatial_bestmatch.llm import pii
from spatial_bestmatch.llm.common import materialise

from ..conftest import SF


def test_stages(spark):
    docs = corpus_pipeline.load_documents(spark, SF)
    first, seen = docs, [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        out = materialise(stage(spark, docs, SF))
        if name != "packing":
            assert out.columns == first.columns and out.schema.simpleString() == first.schema.simpleString()
            assert out.select("doc_id").subtract(docs.select("doc_id")).count() == 0
        if name == "personal data":
            assert not any(pii.base_spans(r["text"]) for r in out.collect())
            assert out.filter(F.length("text") != F.col("n_chars")).count() == 0
        seen.append(out.count())
        docs = out
    assert seen[0] >= seen[1] >= seen[2] >= seen[3] == seen[4] and seen[4] > 0.6 * seen[0]
    assert docs.filter("length > 4096").count() == 0 and _tokenizer_assets.path("word_bpe_49k.json")
    assert len(corpus_pipeline.STAGES) == 5 and corpus_pipeline.ORACLE_SQL is None
