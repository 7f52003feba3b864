"""Impurity of class counts as native column expressions; counts are integers until the last division."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

DIGITS = 12


def _sum(columns: list[Column]) -> Column:
    return reduce(lambda a, b: a + b, columns)


def _squares(counts: list[Column]) -> Column:
    return _sum([c.cast("double") * c.cast("double") for c in counts])


def gini(counts: list[Column]) -> Column:
    """1 minus the sum of the squared class shares; null for an empty node."""
    n = _sum(counts).cast("double")
    return F.round(1 - _squares(counts) / F.nullif(n * n, F.lit(0.0)), DIGITS)


def split_score(left: list[Column], total: list[Column]) -> Column:
    """Weighted Gini of a binary split, from the left counts and the node's."""
    right = [t - x for t, x in zip(total, left, strict=True)]
    nl, nr = _sum(left).cast("double"), _sum(right).cast("double")
    return F.round((nl - _squares(left) / F.nullif(nl, F.lit(0.0)) + nr - _squares(right) / F.nullif(nr, F.lit(0.0))) / (nl + nr), DIGITS)


def entropy(counts: list[Column]) -> Column:
    n = _sum(counts).cast("double")
    return _sum([F.when(c > 0, -(c / n) * F.log2(c / n)).otherwise(F.lit(0.0)) for c in counts])


def weighted_entropy(left: list[Column], total: list[Column]) -> Column:
    right = [t - x for t, x in zip(total, left, strict=True)]
    nl, nr = _sum(left).cast("double"), _sum(right).cast("double")
    return F.round((F.when(nl > 0, nl * entropy(left)).otherwise(0.0) + F.when(nr > 0, nr * entropy(right)).otherwise(0.0)) / (nl + nr), DIGITS)


def gain_ratio(left: list[Column], total: list[Column]) -> Column:
    """Information gain over split information, negated and rounded so that less is better, as with the other scores."""
    nl, n = _sum(left), _sum(total)
    return F.round(-(entropy(total) - weighted_entropy(left, total)) / F.nullif(entropy([nl, n - nl]), F.lit(0.0)), DIGITS)


SCORES = {"gini": split_score, "entropy": weighted_entropy, "gain_ratio": gain_ratio}


def node_impurity(criterion: str, counts: list[int]) -> float:
    """Of a node on the driver; what a split's score must be below (for gain_ratio: 0)."""
    from math import log2

    n = sum(counts)
    if criterion == "gain_ratio" or not n:
        return 0.0
    if criterion == "entropy":
        return -sum(c / n * log2(c / n) for c in counts if c)
    return 1 - sum(c * c for c in counts) / (n * n)


def split_value(criterion: str, left: list[int], total: list[int]) -> float:
    """As SCORES, on plain numbers; an empty side counts as no split."""
    from math import log2

    right = [t - x for t, x in zip(total, left, strict=True)]
    nl, nr = sum(left), sum(right)
    if criterion == "gini":
        return round((nl - sum(x * x for x in left) / max(nl, 1) + nr - sum(x * x for x in right) / max(nr, 1)) / (nl + nr), DIGITS)
    inner = (nl * node_impurity("entropy", left) + nr * node_impurity("entropy", right)) / (nl + nr)
    if criterion == "entropy":
        return round(inner, DIGITS)
    information = -sum(n / (nl + nr) * log2(n / (nl + nr)) for n in (nl, nr) if n)
    return round(-(node_impurity("entropy", total) - inner) / information, DIGITS) if information else 0.0
