"""Maintainers and baselines."""
