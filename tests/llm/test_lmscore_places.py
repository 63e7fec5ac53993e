import numpy as np

from rowsense.llm import lmscore


def test_every_place_of_a_text_is_learned_from(spark):
    """The rounds together take every place: no word of a long text keeps the embedding it began with."""
    text = " ".join(f"w{i:03d}" for i in range(200))
    docs = spark.createDataFrame([(0, text)], "doc_id long, text string").selectExpr("*", "0L as __key")
    vocab, counts, net, _ = lmscore.learn(docs)
    fresh = lmscore.Network.fresh(vocab, counts.sum((0, 1)))
    at = vocab.ids(text)
    assert len(set(at.tolist())) == 200
    assert (np.abs(net.par[0][at] - fresh.par[0][at]).max(1) > 0).all()
