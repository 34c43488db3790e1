"""Colourings, subproblem algebra and SQL functions."""
