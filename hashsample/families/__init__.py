"""Families of the engine."""
