"""Measures, size models and codecs."""
