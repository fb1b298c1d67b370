"""Maintenance over notification streams, and monitoring of them."""
