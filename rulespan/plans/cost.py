"""Cost model: predicted operation counts for given rules, chosen rules, rows and attributes."""

from __future__ import annotations

from math import log2


def row_cost(rows: int, attributes: int) -> float:
    return rows * (attributes + log2(max(2, rows)))


def predicted_cost(kind: str, k: int, chosen: int, rows: int, attributes: int, patterns: int | None = None) -> float:
    c = row_cost(rows, attributes)
    return {
        "objective": chosen**2 * c,
        "opt_estimate": k**2 * c,
        "local_search_low": k**2 * c + chosen**3 * c,
        "local_search_high": k**2 * c + k**2 * chosen**2 * c,
        "fast": k**2 + attributes * k + attributes * rows,
        "counters": rows * attributes + k * (patterns or rows),
    }[kind]


def predicted_speedup(k: int, chosen: int, rows: int, attributes: int) -> tuple[float, float]:
    fast = predicted_cost("fast", k, chosen, rows, attributes)
    return tuple(predicted_cost(f"local_search_{x}", k, chosen, rows, attributes) / fast for x in ("low", "high"))
