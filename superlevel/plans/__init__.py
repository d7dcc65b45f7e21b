"""Rounds, measures, workloads and oracles."""
