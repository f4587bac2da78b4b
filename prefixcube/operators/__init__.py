"""Cube operators: base relation, orders, codes, sweeps, forests, baselines."""
