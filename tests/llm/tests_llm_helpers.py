"""Brute-force versions that several tests use."""

from test_native import water_fill
from test_ngram_join import brute as brute_components

__all__ = ["brute_components", "water_fill"]
