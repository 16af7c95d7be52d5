"""Samplers over streams."""
