"""Shuffles of a phase are let go before the next phase writes its own."""

from topgrove.llm import op4_language_model as op4


def test_no_phase_of_the_language_model_keeps_the_shuffles_of_another(spark, monkeypatch):
    settle, release, events = op4.settle, op4.release, []
    monkeypatch.setattr(op4, "settle", lambda df: events.append("settle") or settle(df))
    monkeypatch.setattr(op4, "release", lambda s: events.append("release") or release(s))
    docs = spark.createDataFrame([(k, f"some words of text {k % 3} and more words") for k in range(20)], "doc_id long, text string")
    assert op4.score_texts(docs).count() == 20
    assert events.count("settle") >= 5
    assert ("settle", "settle") not in list(zip(events, events[1:], strict=False))
