"""Live operators."""
