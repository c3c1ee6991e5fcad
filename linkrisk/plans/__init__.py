"""Materialised steps, workloads and their queries."""
