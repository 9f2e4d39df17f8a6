"""Repair pipelines, measures and experiments."""
