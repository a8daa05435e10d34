"""Sizes that guarantees ask for, and limits no method beats."""

from __future__ import annotations

import math


def _check(eps: float, delta: float = 0.1) -> None:
    if not 0 < eps < 1 or not 0 < delta < 1:
        raise ValueError("eps and delta lie between 0 and 1")


def rows(eps: float, delta: float, tight: bool = False, variable: bool = False) -> int:
    """Sampled rows for an additive error eps with probability 1 - delta.

    The plain constant is 2 / eps**2 (4 for tableaux that come later); the tight
    one is what the exponential bound needs, a fourth of it.
    """
    _check(eps, delta)
    c = (4 if variable else 2) * (0.25 if tight else 1.0)
    return math.ceil(c * math.log(2 / delta) / eps**2)


def eps_for(t: int, delta: float, tight: bool = False) -> float:
    """The error that t sampled rows guarantee."""
    return math.sqrt((0.5 if tight else 2.0) * math.log(2 / delta) / t)


def reservoir(eps: float, delta: float) -> int:
    """Rows of one group for an error eps."""
    _check(eps, delta)
    return math.ceil(2 * math.log(2 / delta) / eps**2)


def counters(eps: float) -> int:
    """Bounded counters for a certain error eps."""
    _check(eps)
    return math.ceil(1 / eps)


def sketch(eps: float, delta: float) -> int:
    """Count-Min cells per level."""
    _check(eps, delta)
    return math.ceil(2 * math.log(1 / delta) / eps**3)


def two_scan(eps: float, delta: float, tight: bool = False, variable: bool = False) -> dict:
    """t and z with the error split evenly between the row sample and the reservoirs."""
    _check(eps, delta)
    return {"t": rows(eps / 2, delta, tight, variable), "z": reservoir(eps / 2, delta)}


def variable_error(eps: float, support: float) -> float:
    """Error of a summary sized for eps once the tableau covers ``support``."""
    return 1.0 if support <= 0 else min(1.0, eps / math.sqrt(support))


def lower(kind: str, n: int | None = None, passes: int = 1, eps: float | None = None) -> float:
    """Order of the space that is needed: "relative" and "row_sample" in n, "additive" in eps."""
    if kind == "relative":
        return n / passes
    if kind == "additive":
        return 1 / eps**2
    if kind == "row_sample":
        return math.sqrt(n) / eps
    raise ValueError(kind)


def promise(additive: float | None = None, relative: float | None = None, **size) -> dict:
    """Parameters for a promised error; a relative one cannot be had in small space."""
    if relative is not None:
        raise ValueError("no summary smaller than the relation promises a relative error")
    return two_scan(additive, size.get("delta", 0.1))
