"""Scans, baselines and surrounding relational operators."""
