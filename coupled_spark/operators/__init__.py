"""Tensor algebra, factor updates, fitting loops, baselines and discovery."""
