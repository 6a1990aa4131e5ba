"""Operators for preparing training text at scale.

Nothing else in ``coupled_spark`` imports this subpackage; it can be removed
without touching the factorization engine.
"""
