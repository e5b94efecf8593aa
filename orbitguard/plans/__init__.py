"""Iteration, experiments and baselines built from the operators."""
