"""Baselines, reports and measures."""
