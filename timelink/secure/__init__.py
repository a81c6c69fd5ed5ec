"""Simulated cryptographic parties."""
