"""Repair of streams."""
