"""Measures that merge, and user-defined functions."""
