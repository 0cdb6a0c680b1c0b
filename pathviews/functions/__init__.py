"""Measures and report functions."""
