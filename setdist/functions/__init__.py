"""Distances and bounds as column expressions and as array functions."""
