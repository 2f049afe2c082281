"""Structured Streaming forms of the workloads and searches."""
