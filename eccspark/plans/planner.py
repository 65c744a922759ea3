"""Choosing layouts and methods by the work they are known to take."""

from __future__ import annotations

import math


def work_model(method: str, n: int, m: int, k: int = 1, eps: float = 0.1, eta: float = 1 / 3) -> float:
    """Leading terms of each method's work, in node and edge visits."""
    log = lambda x: math.log(max(x, 2))
    t = math.ceil(16 / eps)
    return {
        "exact": lambda: n * m,
        "sampled": lambda: k * m,
        "two_phase": lambda: 2 * k * m + n,
        "cover": lambda: k * m + k * n,
        "single": lambda: m,
        "hitting": lambda: m * math.sqrt(n) * log(n),
        "truncated": lambda: n * log(n) * log(1 / eps) / eps**2,
        "truncated_early": lambda: n / eps + eps**-3,
        "tester": lambda: sample_queries(eps, eta),
        "bfs": lambda: n + t,
    }[method]()


def sample_queries(eps: float, eta: float) -> float:
    """Bound on the single-node tester's queries."""
    t = math.ceil(16 / eps)
    tau = t * math.log(t)
    return math.ceil(2 * math.log(1 / eta) / eps) * (tau**2 + tau)


def depth_model(method: str, n: int, k: int, diameter: int, eps: float = 0.1) -> float:
    """Rounds one after another."""
    log = math.log(max(n, 2))
    if method == "cover":
        return diameter * log + math.log(max(k * n, 2)) ** 3
    if method == "truncated":
        return math.log(1 / eps) * log / eps
    return diameter * log


def choose(n: int, m: int, k: int, driver_words: int = 4_000_000) -> dict[str, str]:
    """Layout, greedy and search for a run of k sources: bits serve 63 sources a row and pay off from two on."""
    words = -(-k // 63)
    return {
        "layout": "bits" if k > 1 else "rows",
        "greedy": "driver" if min(n, 1 << min(k, 40)) * words <= driver_words else "distributed",
        "search": "truncated" if work_model("truncated", n, m) < work_model("sampled", n, m, k) else "full",
    }
