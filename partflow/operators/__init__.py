"""Partitioners, repartitioners, measures and applications."""
