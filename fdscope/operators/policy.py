"""When to refine partitions: measures of a level, and the decision."""

from __future__ import annotations

DEFAULT_THRESHOLD = 3.0


def efficiency(valid_after: int, total_before: int) -> float:
    """The share of a level's dependencies that held."""
    return valid_after / total_before if total_before else 0.0


def inefficiency(reusable: int, remaining: int) -> float:
    """Partitions that would be kept, per dependency that is still to be validated; without any such, refining is never worth it."""
    return reusable / remaining if remaining else float("inf")


def ratio(eff: float, ineff: float) -> float:
    if ineff == float("inf"):
        return 0.0
    return eff / ineff if ineff else (float("inf") if eff else 0.0)


def should_refine(level: int, eff: float, ineff: float, threshold: float = DEFAULT_THRESHOLD, policy: str = "ratio") -> bool:
    """policy: 'ratio', 'never' (validation from the relation itself), 'always'."""
    if policy == "never" or level <= 1 or ineff in (0.0, float("inf")):
        return False
    return policy == "always" or ratio(eff, ineff) > threshold
