"""How near the trained class weights come to the likelihood that many more rounds reach."""

import numpy as np

from topgrove.llm import op4_language_model as op4


def test_training_gains_most_of_what_more_rounds_gain(spark, monkeypatch):
    r = np.random.default_rng(3)
    k = op4.GROUPS + 1
    context = np.sort(r.choice(op4.CODES * k * k, 600, replace=False)).astype(np.int32)
    truth = np.exp(op4.log_classes(r.normal(size=(op4.FEATURES, op4.CLASSES)), context))
    n = np.stack([r.multinomial(400, p / p.sum()) for p in truth]).astype(np.int64)
    pairs = np.zeros((op4.CODES, op4.CLASSES), np.int64)
    np.add.at(pairs, context // (k * k), n)
    rows = [(s, bytearray(context[s::8].tobytes()), bytearray(n[s::8].tobytes())) for s in range(8)]
    stats = spark.createDataFrame(rows, "shard int, context binary, n binary")

    def likelihood(rounds):
        monkeypatch.setattr(op4, "ROUNDS", rounds)
        return float((op4.log_classes(op4.train_classes(stats, pairs), context) * n).sum() / n.sum())

    kept = op4.ROUNDS
    start, reached, far = likelihood(0), likelihood(kept), likelihood(80)
    assert reached - start > 0.979 * (far - start)
