import math

import numpy as np
import pytest
from hypothesis import given
from hypothesis import strategies as st

from tuplesieve.functions.sql import encode
from tuplesieve.operators import robust
from tuplesieve.plans import sizing
from tuplesieve.plans.spec import ANY, Eq, In, IndexSpec, IsNull, NotAnswerable, compile_predicates, mask_list, mask_of

GOLDEN = [(0.9, 0.05, 0.01, 2.376205, 1.070170, 4.639298), (0.5, 0.01, 0.01, 1.614463, 4.782070, 6.224765), (0.99, 0.2, 0.01, 1.539573, 0.124495, 6.380638), (0.7, 0.02, 0.001, 2.133613, 2.959156, 9.936752), (0.5, 0.005, 0.01, 1.958518, 5.508660, 5.508660)]


@pytest.mark.parametrize("tpr,fpr,rate,kl,b2,b", GOLDEN)
def test_sandwich_golden(tpr, fpr, rate, kl, b2, b):
    assert sizing.kl(tpr, fpr) == pytest.approx(kl, abs=1e-6)
    assert sizing.sandwich_backup_bits(tpr, fpr) == pytest.approx(b2, abs=1e-6)
    assert sizing.sandwich_bits(rate, tpr, fpr) == pytest.approx(b, abs=1e-6)
    assert sizing.sandwich_rate(b, b2, tpr, fpr) == pytest.approx(rate, abs=1e-6)


def test_classical_sizes():
    assert sizing.ideal_bits(0.01) == pytest.approx(9.585058, abs=1e-6) and sizing.ideal_bits(0.001) == pytest.approx(14.377588, abs=1e-6)
    assert sizing.A == pytest.approx(0.618503, abs=1e-6)
    s = sizing.classical(1_000_000, 0.01)
    assert s.h == 7 and s.bits_per_key == pytest.approx(9.5930, abs=1e-3)
    assert sizing.classical(0, 0.01).m == 0 and sizing.classical(5, 1.0).m == 0


def test_negative_front_becomes_plain():
    plan = sizing.choose_layout(0.01, 0.9, 0.008)
    assert plan.layout == "plain" and plan.bits_per_key == pytest.approx(1.291817, abs=1e-6)
    assert sizing.choose_layout(0.01, 0.1, 0.2).layout == "classical"
    assert sizing.choose_layout(0.01, 0.9, 0.05, n=10, model_bits=10_000).layout == "classical"


@given(st.lists(st.tuples(st.floats(0.02, 0.98), st.floats(0.001, 0.9)), min_size=2, max_size=8))
def test_largest_divergence_has_fewest_bits(points):
    rate = 1e-4
    inside = [(t, f) for t, f in points if t > f and rate < f / t]
    if inside:
        bits = {p: sizing.sandwich_bits(rate, *p) for p in inside}
        assert bits[max(inside, key=lambda p: sizing.kl(*p))] == pytest.approx(min(bits.values()))
        for t, f in inside:  # no other backup share does better
            b2, b = sizing.sandwich_backup_bits(t, f), sizing.sandwich_bits(rate, t, f)
            for other in (b2 * 0.8, b2 * 1.2 + 0.01):
                assert sizing.sandwich_rate(b, other, t, f) >= rate - 1e-9


@pytest.mark.parametrize("z,lam,shift,slope", [(-3, 0.3, 3.8473, -0.3), (0, 0.3, 0.8473, -0.3), (2, 0.3, 0, -0.1192), (-1, 1.2, 0, -0.7311)])
def test_profiled_shift_is_the_minimum(z, lam, shift, slope):
    grid = np.linspace(-10, 10, 200_001)
    least = robust.positive_loss(z, grid, lam).min()
    assert robust.profiled_loss(z, lam) == pytest.approx(least, abs=1e-6)
    assert robust.best_shift(z, lam) == pytest.approx(shift, abs=1e-4)
    got = robust.ShiftedLoss(lam).gradient(np.array([float(z)]), np.array([1.0]))[0]
    assert got == pytest.approx(slope, abs=1e-4)


def test_explicit_shifts_settle_at_the_profile():
    loss = robust.ShiftedLoss(0.3, "explicit", rate=0.5)
    z, y, ids = np.array([-3.0, 0.0, 2.0]), np.ones(3), np.arange(3)
    for _ in range(400):
        g = loss.gradient(z, y, ids)
    assert [loss.shifts[i] for i in range(3)] == pytest.approx(robust.best_shift(z, 0.3).tolist(), abs=1e-3)
    assert g == pytest.approx(robust.ShiftedLoss(0.3).gradient(z, y), abs=1e-3)


def test_predicates_compile_to_tuples():
    spec = IndexSpec(("a", "b", "c"))
    assert compile_predicates([Eq("a", 1), In("b", (2, 3))], spec) == [{"a": 1, "b": 2, "c": ANY}, {"a": 1, "b": 3, "c": ANY}]
    assert compile_predicates([IsNull("c")], spec) == [{"a": ANY, "b": ANY, "c": None}]
    assert compile_predicates([Eq("a", 1), Eq("a", 2)], spec) == []
    with pytest.raises(NotAnswerable):
        compile_predicates(["a > 1"], spec)
    assert mask_of(("a", "b", "c"), ["b"]) == 0b101 and mask_list(2) == [0, 1, 2]


@given(st.lists(st.one_of(st.none(), st.text(max_size=4), st.sampled_from(["", "*", "~", "v1:a", "é"])), min_size=2, max_size=2), st.lists(st.one_of(st.none(), st.text(max_size=4), st.sampled_from(["", "*", "~", "v1:a", "é"])), min_size=2, max_size=2), st.integers(0, 3), st.integers(0, 3))
def test_keys_never_collide(a, b, m, n):
    blank = lambda t, k: tuple("any" if k >> (1 - i) & 1 else ("value", v) for i, v in enumerate(t))
    clean = lambda t: [None if v is None else v.encode("utf-8", "ignore").decode() for v in t]
    a, b = clean(a), clean(b)
    assert (encode(a, m) == encode(b, n)) == (blank(a, m) == blank(b, n))


def test_rates():
    assert sizing.plain_rate(0.005, 0.005) == pytest.approx(0.009975)
    assert math.isinf(sizing.plain_bits(0.01, 0.9, 0.02))
