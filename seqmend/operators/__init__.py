"""Repair of structure and values, rules and baselines."""
