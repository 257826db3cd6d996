"""Exact measures, signatures, padding, sketches, indexes, baselines and measures."""
