"""SQL surface and plan checks."""
