"""Streams of status records: latest state, windows, sessions, duplicates, additive counts; each works on a batch frame too."""

from .status import client_sessions, job_states, late_reports, latest_state, load_windows, op_windows, streaming_counts, without_duplicates

__all__ = ["client_sessions", "job_states", "late_reports", "latest_state", "load_windows", "op_windows", "streaming_counts", "without_duplicates"]
