"""Column functions: impurity measures and their split scores."""

from .impurity import entropy, gain_ratio, gini, split_score, weighted_entropy

__all__ = ["entropy", "gain_ratio", "gini", "split_score", "weighted_entropy"]
