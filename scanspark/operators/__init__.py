"""Sampling and scan operators."""
