import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from meshagg.functions import gradients as g


def test_worked_values():
    total, link = g.grad_total(0.1, 4, 3), g.grad_maxlink(0.1, 3)
    assert total == pytest.approx([0.05, 0.075, 0.0875])
    assert link == pytest.approx([0.1 / 3, 0.2 / 3, 0.1])
    assert g.grad_blend(total, link) == pytest.approx([0.0416667, 0.0708333, 0.09375], abs=1e-6)
    assert [1 / s for s in g.steps(total)] == pytest.approx([20, 40, 80])


def test_path_like_trees_are_refused():
    with pytest.raises(ValueError):
        g.grad_total(0.1, 1.0, 3)


@settings(max_examples=50, deadline=None)
@given(st.floats(1.2, 8), st.integers(1, 12), st.floats(0.001, 0.2))
def test_gradients_are_valid_and_bounded(d, h, eps):
    total, link = g.grad_total(eps, d, h), g.grad_maxlink(eps, h)
    mix = g.grad_blend(total, link)
    profile = {i: max(1, round(d ** (h - i))) for i in range(1, h + 1)}
    for x in (total, link, mix):
        assert g.validate_gradient(x, eps)
    assert total[-1] < eps and g.grad_total(eps, d, h, spend_all=True)[-1] == eps
    assert g.bound_total(profile, mix) <= 2 * g.bound_total(profile, total) + 1e-6
    assert g.bound_maxlink(profile, mix) <= 2 * g.bound_maxlink(profile, link) + 1e-6
    assert g.bound_total(profile, g.scale_gradient(total, 3)) == pytest.approx(3 * g.bound_total(profile, total))
    assert g.bound_total(profile, g.raise_from(total, (h + 1) // 2, 0.01)) <= g.bound_total(profile, total) + 1e-9
