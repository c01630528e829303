"""Mask algebra and SQL functions."""
