"""Inclusion probabilities, variances and bounds, as column arithmetic and as plain numbers.

Every function takes columns or numbers; products of ratios are used throughout, never factorials.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

#: 1 / (k * log2 e): how the spread of the distinct count falls with the buckets.
PER_BUCKET = 1.4426


def _col(x):
    return x if isinstance(x, Column) else F.lit(float(x))


def gamma(j: int, kept, n) -> Column:
    """Chance that j given edges are all among `kept` of n, drawn without replacement."""
    kept, n = _col(kept), _col(n)
    out = F.lit(1.0)
    for i in range(j):
        out = out * (kept - i) / (n - i)
    return out


def beta(j: int, k, n) -> Column:
    """Chance that j given edges are all kept by k buckets: inclusion and exclusion over empty buckets.

    An edge is kept if it is its bucket's least.  Summed over the number c of non-empty
    buckets, the chance is E[falling(c, j)] / falling(n, j), and the expected falling
    factorial comes from the chances that i given buckets are empty.
    """
    k, n = _col(k), _col(n)
    expected = F.lit(0.0)
    sign = 1.0
    for i in range(j + 1):
        empty = F.exp(n * F.log1p(-F.lit(float(i)) / k)) if i else F.lit(1.0)
        expected = expected + F.lit(sign * math.comb(j, i)) * empty
        sign = -sign
    falling_k, falling_n = F.lit(1.0), F.lit(1.0)
    for i in range(j):
        falling_k, falling_n = falling_k * (k - i), falling_n * (n - i)
    return falling_k * expected / falling_n


def alpha3(k, n) -> Column:
    """Chance that a triangle is whole in a bottom-k sample."""
    return F.least(F.lit(1.0), gamma(3, k, n))


def variance_terms(kept, n) -> dict[str, Column]:
    """What single triangles, pairs that share an edge, and other pairs add to the variance."""
    g3, g5, g6 = gamma(3, kept, n), gamma(5, kept, n), gamma(6, kept, n)
    return {"theta3": 1 / g3 - 1, "theta5": g5 / (g3 * g3) - 1, "theta6": g6 / (g3 * g3) - 1}


def estimate_variance(tau, sharing, kept, n) -> Column:
    """Variance of the estimate of tau triangles of which `sharing` pairs share an edge."""
    tau, sharing = _col(tau), _col(sharing)
    t = variance_terms(kept, n)
    others = tau * (tau - 1) / 2 - sharing
    return tau * t["theta3"] + 2 * sharing * t["theta5"] + 2 * others * t["theta6"]


def distinct_variance_approx(n, k) -> Column:
    """n^2 / (1.4426 k), for 128 buckets or more."""
    return _col(n) * _col(n) / (PER_BUCKET * _col(k))


def distinct_tail_bound(eps: float, k: float) -> float:
    """Bound on the chance that the distinct count is off by a share eps or more."""
    return 1 / (PER_BUCKET * k * eps * eps)


def error_with_distinct(eps: float, n) -> Column:
    """Error share of n (n - 1) (n - 2) if n is off by a share eps; about 3 eps."""
    n = _col(n)
    ratio = (n * (1 + eps)) * (n * (1 + eps) - 1) * (n * (1 + eps) - 2) / (n * (n - 1) * (n - 2))
    return ratio - 1


def confidence(eps: float, eps_n: float, tau, sharing, kept, n, k) -> dict[str, Column]:
    """Least chance that the estimate is off by less than a share eps_star.

    eps: error share of the triangle sample by itself; eps_n: of the distinct count.
    """
    of_n = error_with_distinct(eps_n, n)
    star = (1 + F.lit(float(eps))) * (1 + of_n) - 1
    sampled = estimate_variance(tau, sharing, kept, n) / (_col(tau) * _col(tau) * eps * eps)
    counted = distinct_variance_approx(n, k) / (_col(n) * _col(n) * eps_n * eps_n)
    return {"eps3": of_n, "eps_star": star, "chance": F.greatest(F.lit(0.0), (1 - sampled) * (1 - counted))}


def harmonic_between(low: float, high: float) -> float:
    """Sum of 1 / i for low < i <= high."""
    start = min(high, max(low, 1000))
    direct = sum(1 / i for i in range(int(low) + 1, int(start) + 1))
    tail = lambda x: math.log(x) + 1 / (2 * x) - 1 / (12 * x * x)
    return direct + (tail(high) - tail(start) if high > start else 0.0)


#: Beyond so many edges a bucket, the chance that a bucket is empty is below the rounding of a double.
FULL = 40


def expected_insertions(k: int, n: int) -> float:
    """Edges that enter k buckets while n distinct ones arrive: the l-th enters where its bucket has none lower."""
    near, q = min(int(n), FULL * int(k)), 1 - 1 / k
    return k * (harmonic_between(0, n) - math.fsum(q**i / i for i in range(1, near + 1)))


def expected_deletions(k: int, n: int) -> float:
    """Edges that leave a bottom-k sample: about k ln(n / k)."""
    return k * harmonic_between(k, n) if n > k else 0.0


def pair_bound(eps: float, eps_n: float, tau, sharing, kept, n, k) -> dict[str, Column]:
    """As `confidence`, by the sum of both chances to be off rather than by the product of the chances not to be.

    For a class of directed triangles, tau and sharing are those of the class alone.
    """
    of_n = error_with_distinct(eps_n, n)
    star = (1 + F.lit(float(eps))) * (1 + of_n) - 1
    variance = estimate_variance(tau, sharing, kept, n)
    off = distinct_variance_approx(n, k) / (_col(n) * _col(n) * eps_n * eps_n) + variance / (_col(tau) * _col(tau) * eps * eps)
    return {"variance": variance, "eps_star": star, "chance": F.greatest(F.lit(0.0), 1 - off)}
