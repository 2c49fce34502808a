"""Transforms, stores, queries and baselines as DataFrame operators."""
