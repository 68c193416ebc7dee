"""The application language."""
