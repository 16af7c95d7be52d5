"""Formulas and keys: plain numbers, numpy arrays or Spark columns."""
