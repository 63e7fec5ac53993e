import numpy as np

from rowsense.operators.rule_learner import learn


def test_finds_conjunction_and_exports(spark):
    rng = np.random.default_rng(1)
    x = rng.random((600, 3))
    y = np.where((x[:, 0] > 0.7) & (x[:, 1] <= 0.4), "bad", "good")
    rl = learn(x, y, ["a", "b", "c"])
    assert (rl.predict(x) == y).mean() > 0.97
    df = spark.createDataFrame([tuple(map(float, r)) for r in x[:50]], "a double, b double, c double")
    got = [r[0] for r in df.select(rl.column()).collect()]
    assert got == list(rl.predict(x[:50]))


def test_degenerate_inputs():
    assert learn(np.zeros((0, 1)), np.array([]), ["a"]).rules == []
    one = learn(np.ones((4, 1)), np.array(["g"] * 4), ["a"])
    assert one.rules == [] and list(one.predict(np.ones((1, 1)))) == ["g"]
