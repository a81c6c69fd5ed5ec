"""Protocols, baselines, measures and privacy analysis."""
