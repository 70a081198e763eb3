"""Operators: bit index, error models, miners, non-triviality, ranking, baselines."""
