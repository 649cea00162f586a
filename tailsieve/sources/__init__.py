"""Readers, planted workloads and sinks."""
