"""Linking records of entities whose values change over time, without sharing the values."""
