"""Parameters of the tests, as plain numbers and as SQL expressions.

Every function that takes a logarithm has ``base``; the natural one is the
default because the published sample size follows from it.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

E = "e"


def log(x: float, base: str | float = E) -> float:
    return math.log(x) if base == E else math.log(x) / math.log(float(base))


def check_unit(name: str, x: float, closed: bool = False) -> None:
    if not (0 < x < 1 or (closed and x == 1)):
        raise ValueError(f"{name} must lie in (0, 1{']' if closed else ')'}, not {x}")


# ---- rates ---------------------------------------------------------------


def tau_rate(n: int, d: int, const: float = 0.5) -> float:
    """Truncation level of the connectivity test."""
    return const * math.sqrt(math.log(d) / n)


def lambda_rate(n: int, d: int, const: float = 1.5) -> float:
    """Penalty of the witness test and the constrained estimator."""
    return const * math.sqrt(math.log(d) / n)


def epsilon_default(s: int, d: int) -> float:
    """Distance at which one missing link separates the hypotheses."""
    return 2.0 / (s * d)


# ---- connectivity --------------------------------------------------------


def levels(eps: float, s: int, d: int, base: str | float = E) -> int:
    """Number of levels; at least one, else the test would reject without looking."""
    check_unit("epsilon", eps, closed=True)
    x = 8.0 / (eps * s)
    if log(x, base) <= 0:
        raise ValueError(f"epsilon * s = {eps * s} leaves no level: it must be below 8")
    return min(math.ceil(log(x, base)), d)


def seeds_at(level: int, eps: float, s: int, d: int, base: str | float = E) -> int:
    """Seeds of a level: fewer as the walks get longer."""
    return min(math.ceil(32 * log(8.0 / (eps * s), base) / (2**level * eps * s)), d)


def level_plan(eps: float, s: int, d: int, base: str | float = E) -> list[tuple[int, int, int]]:
    """(level, seeds, longest walk) of every level."""
    return [(i, seeds_at(i, eps, s, d, base), 2**i) for i in range(1, levels(eps, s, d, base) + 1)]


def misses_halves(eps: float, s: int, d: int, base: str | float = E) -> bool:
    """Whether a split into two halves is longer than the longest walk."""
    return 2 ** levels(eps, s, d, base) <= d / 2


# ---- colouring and clique ------------------------------------------------


def budget(alpha: float) -> tuple[float, float]:
    """(delta, alpha_1): equal shares of the level for sampling and screening."""
    check_unit("alpha", alpha)
    return alpha / 2, alpha / 2


def sample_size_bipartite(eps: float, delta: float, d: int, ceil: str = "inner", base: str | float = E) -> int:
    """Sampled vertices for two colours; ``ceil`` says which part is rounded up first."""
    check_unit("epsilon", eps, closed=True)
    x = log(1.0 / (eps * delta), base)
    m = math.ceil(x) / eps**2 if ceil == "inner" else x / eps**2
    return max(1, min(math.ceil(m - 1e-9), d))


def sample_size_kcolor(k: int, eps: float, delta: float, d: int, base: str | float = E) -> int:
    check_unit("epsilon", eps, closed=True)
    return max(1, min(math.ceil(k * k * log(k / delta, base) / eps**3 - 1e-9), d))


def q_function(eps: float, delta: float, base: str | float = E) -> float:
    return log(1.0 / delta, base) / eps


def sample_size_clique(eps: float, alpha: float, d: int, rule: str = "printed", base: str | float = E) -> int:
    """Sampled vertices of the clique test.

    The printed divisors (half of epsilon, a fifth of delta) do not give the
    sample size that the published experiment reports; ``reported`` does, with
    a fifth of epsilon and the whole level.
    """
    check_unit("epsilon", eps, closed=True)
    delta, _ = budget(alpha)
    size = 10 * (q_function(eps / 2, delta / 5, base) if rule == "printed" else q_function(eps / 5, alpha, base))
    return max(1, min(math.ceil(size - 1e-9), d))


# ---- cost model ----------------------------------------------------------


def log_cost_sql(method: str, sketch: bool) -> str:
    """Natural log of the operation count as SQL over the columns n, d, s, eps, k, m."""
    size = "m" if sketch else "d"
    return {
        "connectivity": "ln(n) + ln(d) + ln(least(n, d)) + 2 * ln(greatest(ln(8 / (eps * s)), 1)) - ln(eps)" if sketch else "ln(n) + 2 * ln(d) + ln(least(n, d))",
        "bipartite": f"2 * ln({size})",
        "kcolor": f"{size} * ln(2.445)",
        "clique": f"{size} * ln(3) / 3",
    }[method]


def pays_sql(method: str) -> str:
    """When the sketch is of lower order than the direct way."""
    return {"connectivity": "eps > 1.0 / d", "bipartite": "m < d", "kcolor": "eps > pow(d, -1.0 / 3)", "clique": "eps > 1.0 / d"}[method]


def tau_column(n: Column, d: Column, const: float = 0.5) -> Column:
    return F.lit(const) * F.sqrt(F.log(d) / n)
