"""Selecting grains, bounds, building and storing them, and answering from them."""
