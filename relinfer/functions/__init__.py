"""Activations, feature encodings and scalar helpers."""
