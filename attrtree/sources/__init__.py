"""Data sources of jobs: one way to open tables, files and queries, mediation, replicas, attribute-relation files."""

from .access import DataSource, mediate, open_source, pick_replica, read_arff

__all__ = ["DataSource", "mediate", "open_source", "pick_replica", "read_arff"]
