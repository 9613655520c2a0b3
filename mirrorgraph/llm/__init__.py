"""Operators for training-data corpora; self-contained, imported by nothing else in the library."""
