"""Generators, divergences, box bounds and workload statistics as expressions."""
