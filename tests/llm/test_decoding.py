"""The pipeline's last stage decodes what it encodes."""

import pytest

from cadence.llm import pieces


def test_last_stage_decodes(spark, monkeypatch):
    import corpus_pipeline

    rows = [(1, "Plain words,  two spaces\nand a line."), (2, None), (3, ""), (4, "\u65e5\u672c \U0001f600 x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = corpus_pipeline.as_pieces(spark, docs, "")
    assert got.columns == ["doc_id", "text", "pieces"] and sorted((r["doc_id"], r["text"]) for r in got.collect()) == rows
    encode = pieces.encode
    monkeypatch.setattr(pieces, "encode", lambda df, model: encode(df, model).selectExpr("doc_id", "text", "slice(pieces, 1, 2) AS pieces"))
    with pytest.raises(Exception, match="do not decode"):
        corpus_pipeline.as_pieces(spark, docs, "").collect()
