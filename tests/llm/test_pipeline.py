import hashlib

import sentencepiece

import corpus_pipeline as p
from boundsketch.llm.queries import piece_model_path


def test_stages_in_order(spark, small, tmp_path):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    columns, before = docs.columns, None
    kept = []
    for k, (_, stage) in enumerate(p.STAGES):
        stage(spark, docs, small).write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
        if k < len(p.STAGES) - 1:
            assert docs.columns == columns
        if k == 3:
            before = {r["doc_id"]: r["text"] for r in docs.collect()}
        kept.append(docs.count())
    assert kept == sorted(kept, reverse=True) and kept[0] > kept[2] == kept[3] == kept[4] > 0
    library = sentencepiece.SentencePieceProcessor(model_file=piece_model_path())
    for r in docs.collect():
        want = library.encode(before[r["doc_id"]], add_bos=True, add_eos=True)
        assert r["ids_sha256"] == hashlib.sha256(b"".join(i.to_bytes(4, "little") for i in want)).hexdigest()
    assert sorted(r["doc_id"] for r in p.run(spark, small).collect()) == sorted(before)


def test_secrets_are_gone_and_clean_documents_stay(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    found = {r["doc_id"]: r["spans"] for r in __import__("boundsketch.llm.secret_scan", fromlist=["x"]).scan_secrets(docs).collect()}
    out = {r["doc_id"]: r for r in p.secrets(spark, docs, small).collect()}
    for r in docs.collect():
        text = out[r["doc_id"]]["text"]
        assert (text == r["text"]) == (not found[r["doc_id"]])
        assert out[r["doc_id"]]["n_chars"] == len(text)


def test_defined_cases(spark, small):
    """Nulls in any column, repeated ids, empty and long texts, and an empty table pass through every stage."""
    good = spark.read.parquet(f"{small}/documents.parquet")
    some = good.orderBy("doc_id").limit(30)
    odd = spark.createDataFrame([(None, None, None, None, None), (-1, None, "en", "s", 0), (-2, "", None, "s", 0), (-3, "word " * 200_000, "en", None, None)], good.schema)
    docs = some.unionByName(some.limit(5)).unionByName(odd)
    for table in (docs, docs.limit(0)):
        rows = table
        for name, stage in p.STAGES[:-1]:
            out = stage(spark, rows, small)
            assert out.columns == good.columns, name
            rows = out.cache()
            assert rows.count() <= table.count()
        ids = [r["doc_id"] for r in rows.collect()]
        assert len(ids) == len(set(ids)) and p.encode(spark, rows, small).count() == len(ids)
