"""Cut formulas: when a row's key alone decides whether it is in the sample.

With L = ln(1 / risk) and c the (least) number of rows, the cuts around a sampling rate r are

    hi = r + L/c + sqrt((L/c)^2 + 2 (L/c) r)        keys at or above hi are rejected
    lo = r + 2L/3c - sqrt((2L/3c)^2 + 2 (L/c) r)    keys below lo are accepted

clamped to [0, 1]. Both errors have chance at most `risk`. The formulas run on Python floats,
numpy arrays and Spark columns alike: arguments decide.
"""

from __future__ import annotations

import math
from functools import reduce
from typing import Any

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

RISK = 5e-5


def _ops(*values: Any):
    """(sqrt, max, min) for the kind of numbers given."""
    if any(isinstance(v, Column) for v in values):
        as_col = lambda x: x if isinstance(x, Column) else F.lit(float(x))
        return F.sqrt, lambda a, b: F.greatest(as_col(a), as_col(b)), lambda a, b: F.least(as_col(a), as_col(b))
    if any(isinstance(v, np.ndarray) for v in values):
        return np.sqrt, np.maximum, np.minimum
    return math.sqrt, max, min


def log_risk(risk: float) -> float:
    return -math.log(risk)


def hi_rate(rate: Any, count: Any, risk: float = RISK) -> Any:
    """Reject cut for a rate when at least `count` rows are there."""
    sqrt, most, least = _ops(rate, count)
    g = log_risk(risk) / count
    return least(rate + g + sqrt(g * g + 2 * g * rate), 1.0)


def lo_rate(rate: Any, count: Any, risk: float = RISK) -> Any:
    """Accept cut for a rate when at least `count` rows are there."""
    sqrt, most, least = _ops(rate, count)
    g = log_risk(risk) / count
    h = g * (2 / 3)
    return most(rate + h - sqrt(h * h + 2 * g * rate), 0.0)


def hi(k: Any, n: Any, risk: float = RISK) -> Any:
    """Reject cut when both the sample size and the number of rows are known."""
    return hi_rate(k / n, n, risk)


def lo(k: Any, n: Any, risk: float = RISK) -> Any:
    return lo_rate(k / n, n, risk)


def hi_size(k: Any, seen: Any, risk: float = RISK) -> Any:
    """Reject cut when only the sample size is known and at least `seen` rows have passed."""
    return hi_rate(k / seen, seen, risk)


def hi_size_stratum(k: Any, seen: Any, seen_here: Any, risk: float = RISK) -> Any:
    """As hi_size in strata: all rows bound the rate, the stratum's own rows bound the slack.

    One row is added to the stratum's share, because shares are rounded to whole rows.
    """
    return hi_rate(k / seen + 1.0 / seen_here, seen_here, risk)


def rate_with_slack(p: Any, count: Any, mode: str = "nearest") -> tuple[Any, Any]:
    """(rate for hi, rate for lo) when p * n will be rounded up, down or to the nearest."""
    sqrt, most, least = _ops(p, count)
    up, down = {"ceil": (1.0, 0.0), "floor": (0.0, 1.0), "nearest": (0.5, 0.5)}[mode]
    return least(p + up / count, 1.0), most(p - down / count, 0.0)


def degenerate(k: int, n: int, risk: float = RISK) -> dict[str, bool]:
    """Which cuts are clamped: without accepts (lo = 0) and without rejects (hi = 1)."""
    return {"no_accept": lo(k, n, risk) <= 0 if n else True, "no_reject": hi(k, n, risk) >= 1 if n else True}


def tail_low(t: float, second_moments: float) -> float:
    """Bound on the chance that a sum of nonnegative variables falls t below its mean."""
    return math.exp(-t * t / (2 * second_moments))


def tail_high(t: float, variance: float, largest: float = 1.0) -> float:
    """Bound on the chance that a sum of variables, each at most `largest` over its mean, exceeds its mean by t."""
    return math.exp(-t * t / (2 * variance + 2 * largest * t / 3))


def expected(variant: str, k: float = 0, n: int = 0, p: float = 0, tasks: int = 1, risk: float = RISK) -> dict[str, float]:
    """Expected rows below hi, below lo and between, for n rows in `tasks` equal tasks.

    The online variants sum their running cuts; beyond a million rows in a task the sum is
    taken over a geometric grid with trapezes, which is exact to about 1e-6 of it.
    """
    if variant == "band":
        below, accepted = n * hi(k, n, risk), n * lo(k, n, risk)
    else:
        each = n // tasks
        if each <= 1 << 20:
            j, w = np.arange(1, each + 1, dtype=float), None
        else:
            j = np.unique(np.concatenate([np.arange(1, 4097), np.geomspace(4096, each, 20000).astype(np.int64)])).astype(float)
            w = np.zeros(len(j))
            gap = np.diff(j)
            w[:-1] += (gap + 1) / 2
            w[1:] += (gap - 1) / 2
            w[-1] += 1
        add = lambda v: float((v if w is None else v * w).sum()) * tasks
        if variant == "rate":
            below, accepted = add(hi_rate(p, j, risk)), add(lo_rate(p, j, risk))
        elif variant == "size":
            below, accepted = add(hi_size(k, j, risk)), 0.0
        else:
            raise ValueError(variant)
    return {"below_hi": below, "accepted": accepted, "held": below - accepted}


def bound(variant: str, k: Any, n: Any, m: int = 1, p: Any = 0) -> Any:
    """Leading terms of the storage bounds, without constants."""
    sqrt, most, least = _ops(k, n, p)
    log = (F.log if isinstance(n, Column) else np.log if isinstance(n, np.ndarray) else math.log)(most(n, 2.0))
    return {
        "band": sqrt(k),
        "rate": log + sqrt(k * log),
        "size": k * (log + 1) + sqrt(k) * log,
        "strata": sqrt(m * p * n),
        "strata_rate": m * log + sqrt(m * p * n * log),
        "strata_size": (k + m) * (log + 1) + sqrt(k * m) * log,
        "strata_size_given": k * (log + 1) + sqrt(k * m) * log,
    }[variant]


def total_risk(variant: str, risk: float = RISK, m: int = 1) -> float:
    """Risk of the whole run: two cuts per stratum, one where nothing is accepted early."""
    return risk * m * (1 if variant in ("size", "strata_size") else 2)


def risk_for(variant: str, total: float, m: int = 1) -> float:
    """The risk of one cut that keeps the whole run within `total`."""
    return total / total_risk(variant, 1.0, m)


def _log_binomial(n: int, q: float, i: int) -> float:
    return math.lgamma(n + 1) - math.lgamma(i + 1) - math.lgamma(n - i + 1) + i * math.log(q) + (n - i) * math.log1p(-q)


def _tail(n: int, q: float, start: int, step: int) -> float:
    """Sum of binomial chances from `start` outwards until they no longer count."""
    total, i, term = 0.0, start, None
    while 0 <= i <= n:
        term = math.exp(_log_binomial(n, q, i))
        total += term
        if term < total * 1e-14 and abs(i - n * q) > abs(start - n * q):
            break
        i += step
    return total


def exact_failure(k: int, n: int, risk: float = RISK) -> tuple[float, float]:
    """(chance of fewer than k keys below hi, chance of more than k keys below lo)."""
    top, bottom = hi(k, n, risk), lo(k, n, risk)
    short = 0.0 if top >= 1 else _tail(n, top, k - 1, -1)
    over = 0.0 if bottom <= 0 else _tail(n, bottom, k + 1, 1)
    return short, over


def gate(u: Column, low: Any, high: Any) -> Column:
    """accept, hold or reject for a key, by cuts that may be numbers or columns."""
    return F.when(u < low, F.lit("accept")).when(u < high, F.lit("hold")).otherwise(F.lit("reject"))


def udf_hi(risk: float = RISK):
    """hi as a vectorised UDF of (k, n), to compare with the column form."""
    @F.pandas_udf("double")
    def f(k: pd.Series, n: pd.Series) -> pd.Series:
        return pd.Series(hi(k.to_numpy(float), n.to_numpy(float), risk))

    return f


def smallest(values: list[Column]) -> Column:
    return reduce(F.least, values)
