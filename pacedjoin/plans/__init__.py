"""Pacing ledgers and their relational replay."""
