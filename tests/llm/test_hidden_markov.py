"""The model's start is taken from every training text."""

import numpy as np

from bucketjoin.llm.hidden_markov import start_counts, train_hmm, word_counts


def texts(spark):
    """Two vocabularies; 900 texts, a few without words or id."""
    rows = [(i if i % 50 else None, None if i == 7 else "" if i == 8 else " ".join(f"{'ab'[i % 2]}{(i * j) % 23}" for j in range(20))) for i in range(900)]
    return spark.createDataFrame(rows, "doc_id long, text string")


def test_start_counts_every_training_text(spark):
    docs = texts(spark)
    counts = word_counts(docs).cache()
    model = train_hmm(docs, counts, states=2, own_words=40, iterations=0)
    start = start_counts(docs, model, 2)
    assert start.sum() == model.n and start[-1].sum() == model.end_count == 900
    assert np.array_equal(start[: len(model.top)].sum(1), model.top_count)
    own = start[: len(model.top)]
    assert ((own == 0).any(1)).mean() > 0.9  # the vocabularies are told apart
    assert np.array_equal(start, start_counts(docs.repartition(7), model, 2))
