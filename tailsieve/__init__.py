"""Anomaly localisation on multi-source streams, and operators for large corpora."""
