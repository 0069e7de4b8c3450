"""Scalar and aggregate helpers."""
