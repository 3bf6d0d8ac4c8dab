"""Streaming upkeep of grains."""
