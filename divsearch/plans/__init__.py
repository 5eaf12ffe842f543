"""Experiment runners and the driver's queries."""
