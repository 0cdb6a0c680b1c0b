"""Evaluators: algebra, planned execution, baselines, view storage."""
