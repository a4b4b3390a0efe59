"""Transformations of prepared rows into learner input."""
