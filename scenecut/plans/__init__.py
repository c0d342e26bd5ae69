"""Compositions: end-to-end detection, workloads, SQL twins."""
