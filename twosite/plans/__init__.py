"""Execution methods, baselines, measures and the advisor."""
