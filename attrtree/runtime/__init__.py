"""Asynchronous mining jobs: catalogue, documents, states, information service, broker, journal, workflow."""
