"""Operators of the tree learner: attribute lists, count matrices, split search, probes and growth."""
