"""Parameters of a list as functions of its length: slices, relaxation, levels.

A larger alpha scales the parameter, beta moves the list length (in powers of ten) from which on it departs
from its neutral value.  Rounding before ceil keeps engines alike where a power is a whole number.
"""

from __future__ import annotations

#: SQL of the three functions of list length {n}; the same text runs on Spark and in the SQL check.
SLICES = "CAST(greatest(1, ceil(round(pow(10.0, {a} * (log10({n}) - {b})), 9))) AS BIGINT)"
RELAXATION = "least(1.0, exp(-({a}) * (log10({n}) - {b})))"
LEVELS = "CAST(greatest(0, ceil(round({a} * (log10({n}) - {b}), 9))) AS BIGINT)"


def slices(n: str, alpha: float, beta: float) -> str:
    """Slices of a list: 10 ** (alpha * (log10 n - beta)), at least one."""
    return SLICES.format(n=n, a=float(alpha), b=float(beta))


def relaxation(n: str, alpha: float, beta: float) -> str:
    """Relaxation of a list: exp(-alpha * (log10 n - beta)), at most 1, which means a single shard."""
    return RELAXATION.format(n=n, a=float(alpha), b=float(beta))


def levels(n: str, alpha: float, beta: float) -> str:
    """Levels of a list's hierarchy below its root: alpha * (log10 n - beta), none for short lists."""
    return LEVELS.format(n=n, a=float(alpha), b=float(beta))
