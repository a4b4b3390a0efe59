"""Operators for training-data corpora; no other part of the package imports this one."""
