"""Builders of unit-norm points, and what SQL users call by name."""
