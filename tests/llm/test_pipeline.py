import sys
from pathlib import Path

sys.path.insert(0, str(Path(__file__).parents[2]))
import corpus_pipeline  # noqa: E402


def test_stages_keep_columns_and_take_effect(spark, odd_docs):
    docs = odd_docs.drop("drops")
    kept = corpus_pipeline.language_id(spark, docs, "")
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} >= {1, 2, 6, 7} and kept.where("text is null").count() == 0
    lines = corpus_pipeline.line_dedup(spark, kept, "")
    assert lines.columns == docs.columns and "SHARED" not in lines.where("doc_id = 2").first()["text"]
    near = corpus_pipeline.near_dedup(spark, lines, "")
    ids = sorted((r["doc_id"] for r in near.collect()), key=repr)
    assert near.columns == docs.columns and 7 not in ids and ids.count(2) == 1 and None in ids
    mixed = corpus_pipeline.mix_sources(spark, near, "")
    assert mixed.columns == docs.columns
    assert corpus_pipeline.pack(spark, mixed, "").count() > 0
