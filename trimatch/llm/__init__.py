"""Operators for building large training corpora. Nothing outside this package imports it."""
