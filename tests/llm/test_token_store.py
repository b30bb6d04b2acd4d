import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from bitnear.llm import token_store
from tests.llm.conftest import text
from tests.llm.test_operators import whole_ids


def brute(docs):
    rows = sorted(((r["doc_id"], r["text"]) for r in docs.collect()), key=lambda r: (r[0] is not None, r[0] or 0))
    ids = whole_ids([t for _, t in rows])
    starts = np.cumsum([0, *[len(b) // 4 for b in ids]])
    return [(i, int(a), len(b) // 4, zlib.crc32(b)) for (i, _), a, b in zip(rows, starts, ids, strict=False)]


def test_registered_query_against_brute_force(spark, odd_docs):
    found = token_store.stored_documents(odd_docs).orderBy("start").collect()
    assert [tuple(r) for r in found] == brute(odd_docs)


def test_passage_of_every_document_lies_there_once(spark, tmp_path, monkeypatch):
    """A passage that all documents share is no join key, and its bytes are kept once."""
    monkeypatch.setattr(token_store, "COMMON", 50)
    shared = text(3, 3000)
    docs = spark.createDataFrame([(i, f"{text(1000 + i, 30)} {shared} {text(2000 + i, 30)}") for i in range(120)], "doc_id long, text string")
    path = str(tmp_path / "store")
    token_store.write_store(docs, path)
    records = spark.read.parquet(path).where("kind = 'record'")
    assert records.where(F.length("common") > 0).count() == 1
    found = token_store.read_store(spark, path).orderBy("start")
    assert [(r["doc_id"], r["start"], r["n_tokens"], r["ids_crc32"]) for r in found.collect()] == brute(docs)
    held = records.selectExpr("sum(length(payload)) as n").first()["n"]
    sizes = {}
    for r in token_store.encode_documents(docs).collect():
        sizes |= dict(zip(map(bytes, r["digests"]), np.frombuffer(r["lengths"], "<u4").tolist(), strict=True))
    assert held == 2 * sum(sizes.values()) < 0.6 * sum(2 * n for _, _, n, _ in brute(docs))


@pytest.fixture(scope="module")
def sound(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("stores") / "sound")
    docs = spark.createDataFrame([(i, text(i, 400)) for i in range(40)], "doc_id long, text string")
    token_store.write_store(docs, path, parts=2)
    assert token_store.damaged_parts(spark, path).count() == 0
    return path


def changed(spark, sound, path, change):
    rows = spark.read.schema(token_store.RECORD).parquet(sound)
    change(rows).write.partitionBy("kind").parquet(path)
    return path


@pytest.mark.parametrize(
    ("name", "change"),
    [
        ("lost record", lambda r: r.where("not (kind = 'record' and doc_id = 7)")),
        ("wrong id", lambda r: r.withColumn("doc_id", F.when(F.col("doc_id") == 7, 700).otherwise(F.col("doc_id")))),
        ("swapped ids", lambda r: r.withColumn("doc_id", F.when(F.col("doc_id") == 7, 8).when(F.col("doc_id") == 8, 7).otherwise(F.col("doc_id")))),
        ("wrong size", lambda r: r.withColumn("n_tokens", F.when(F.col("doc_id") == 7, F.col("n_tokens") + 1).otherwise(F.col("n_tokens")))),
        ("wrong count", lambda r: r.withColumn("n_docs", F.col("n_docs") + 1)),
        ("wrong root", lambda r: r.withColumn("root", F.when(F.col("root").isNotNull(), F.lit(b"x" * 16)))),
        ("lost manifest", lambda r: r.where("not (kind = 'manifest' and part = 0)")),
    ],
)
def test_a_changed_store_is_refused(spark, sound, tmp_path, name, change):
    with pytest.raises(ValueError, match="manifests"):
        token_store.read_store(spark, changed(spark, sound, str(tmp_path / "changed"), change))


def test_a_flipped_byte_is_found(spark, sound, tmp_path):
    def flip(rows):
        body = F.unhex(F.concat(F.lit("FF"), F.substring(F.hex("payload"), 3, 1 << 30)))
        return rows.withColumn("payload", F.when(F.col("doc_id") == 7, body).otherwise(F.col("payload")))

    path = changed(spark, sound, str(tmp_path / "flipped"), flip)
    with pytest.raises(Exception, match="damaged"):
        token_store.read_store(spark, path).collect()


def test_subtrees_make_the_same_root(spark, sound, monkeypatch):
    monkeypatch.setattr(token_store, "SUBTREE", 4)
    assert token_store.damaged_parts(spark, sound).count() == 0
