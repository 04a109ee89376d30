"""Encoding, storage, cube algorithms and navigation."""
