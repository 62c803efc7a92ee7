"""Fusion operators and what they are made of."""
