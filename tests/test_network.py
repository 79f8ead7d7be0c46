import numpy as np
import pytest

from tuplesieve.operators.network import Slot, TupleNet, columns_of
from tuplesieve.operators.train import fit_arrays


def _net():
    return TupleNet([Slot("a", "lookup", values=["x", "y", "z"]), Slot("b", "gru", chars="abc")], dim=3, hidden=5, char_dim=2, seed=1)


def test_gradients_agree_with_differences():
    net = _net()
    batch, masks = {"a": ["x", "y", None, "z"], "b": ["abc", None, "ca", "zq"]}, np.array([0, 1, 2, 0])
    cols = columns_of(batch, masks, ["a", "b"])
    weight = np.array([0.3, -0.7, 1.1, 0.4])
    _, saved = net.forward(cols)
    grads = net.backward(saved, weight)
    for name, value in net.params.items():
        for at in list(np.ndindex(value.shape))[:12]:
            old = value[at]
            ends = []
            for step in (1e-6, -1e-6):
                value[at] = old + step
                ends.append(net.forward(cols)[0] @ weight)
            value[at] = old
            assert grads[name][at] == pytest.approx((ends[0] - ends[1]) / 2e-6, abs=1e-5), (name, at)


def test_wildcards_have_vectors_of_their_own():
    net = _net()
    same = columns_of({"a": ["x", "y"], "b": ["abc", "abc"]}, np.array([2, 2]), ["a", "b"])
    z, _ = net.forward(same)
    assert z[0] == z[1]


def test_training_separates_and_is_repeatable():
    rng = np.random.default_rng(0)
    a = rng.choice(["x", "y", "z"], 600).tolist()
    b = rng.choice(["abc", "cab", "ccc"], 600).tolist()
    y = np.array([float((p == "x") == (q == "abc")) for p, q in zip(a, b)])
    run = lambda: fit_arrays(_net(), {"a": a, "b": b}, np.zeros(600, np.int64), y, epochs=40, rate=0.03, batch_rows=100)
    one, two = run(), run()
    z, _ = one.forward(columns_of({"a": a, "b": b}, np.zeros(600, np.int64), ["a", "b"]))
    assert ((z > 0) == y).mean() > 0.95
    assert all((one.params[k] == two.params[k]).all() for k in one.params)
