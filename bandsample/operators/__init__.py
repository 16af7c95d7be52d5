"""Samplers, baselines and the operators around them."""
