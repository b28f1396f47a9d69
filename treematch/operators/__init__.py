"""Structural joins, holistic sweeps, their baselines and relational companions."""
