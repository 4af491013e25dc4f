"""Precision gradients: how much of the error tolerance may be spent up to each height of a tree."""

from __future__ import annotations

import math


def grad_total(eps: float, d: float, h: int, spend_all: bool = False) -> list[float]:
    """Least total communication on a d-dominating tree: eps * (1 - d^(-i/2)) for height i. ``spend_all`` lifts the last one to eps."""
    if d <= 1:
        raise ValueError("the gradient of least total load needs d > 1; take grad_maxlink for a path-like tree")
    out = [eps * (1 - d ** (-i / 2)) for i in range(1, h + 1)]
    return [*out[:-1], eps] if spend_all and out else out


def grad_maxlink(eps: float, h: int) -> list[float]:
    """Least load on the busiest link: equal steps."""
    return [eps * i / h for i in range(1, h + 1)]


def grad_blend(*gradients: list[float], weights: tuple[float, ...] | None = None) -> list[float]:
    """Weighted mean of gradients; within a factor of the number of gradients of each one's optimum."""
    weights = weights or (1.0,) * len(gradients)
    return [sum(w * g[i] for w, g in zip(weights, gradients, strict=True)) / sum(weights) for i in range(len(gradients[0]))]


def scale_gradient(gradient: list[float], c: float) -> list[float]:
    """Divide by c >= 1: worst-case loads grow by c."""
    return [x / c for x in gradient]


def raise_from(gradient: list[float], k: int, delta: float) -> list[float]:
    """Add ``delta`` from height k on: worst-case loads don't grow."""
    return [x + delta if i >= k else x for i, x in enumerate(gradient, 1)]


def validate_gradient(gradient: list[float], eps: float) -> bool:
    return all(b >= a for a, b in zip([0.0, *gradient], gradient, strict=False)) and (not gradient or gradient[-1] <= eps + 1e-12)


def steps(gradient: list[float]) -> list[float]:
    return [b - a for a, b in zip([0.0, *gradient], gradient, strict=False)]


def bound_total(profile: dict[int, int], gradient: list[float]) -> float:
    """Worst-case entries sent in all: a node of height i sends at most 1 / step(i)."""
    return sum(n / s if s > 0 else math.inf for n, s in ((profile.get(i, 0), s) for i, s in enumerate(steps(gradient), 1)) if n)


def bound_maxlink(profile: dict[int, int], gradient: list[float]) -> float:
    return max((1 / s if s > 0 else math.inf for i, s in enumerate(steps(gradient), 1) if profile.get(i, 0)), default=0.0)


def lemma_constant(d: float) -> float:
    """Total entries stay below this many times m / eps."""
    return 1 + 2 / (math.sqrt(d) - 1)


def choose_gradient(profile: dict[int, int], eps: float, d: float, objective: str = "total") -> tuple[str, list[float]]:
    """Of the three gradients the one with the least worst case for an objective, ``total`` or ``maxlink``."""
    h = max(profile)
    total, link = grad_total(eps, d, h), grad_maxlink(eps, h)
    cost = bound_total if objective == "total" else bound_maxlink
    return min((("total", total), ("maxlink", link), ("blend", grad_blend(total, link))), key=lambda x: cost(profile, x[1]))
