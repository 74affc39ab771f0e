"""Copies that the mix makes of one document are encoded with dropout of their own."""

import corpus_pipeline


def test_copies_differ(spark):
    text = " ".join(["international government information"] * 40)
    rows = [(1, text, "en", "a"), (2, text + " end", "en", "a"), (3, text + " stop", "en", "c")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    taken = corpus_pipeline.mix_sources(spark, docs, "").collect()
    coded = corpus_pipeline.encode(spark, corpus_pipeline.mix_sources(spark, docs, ""), "").collect()
    assert len(coded) == len(taken) > len({r["doc_id"] for r in taken})  # some are taken more than once
    assert len({tuple(r["ids"]) for r in coded}) == len(coded)
