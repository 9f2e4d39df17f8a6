"""Patterns, automata and column functions."""
