"""Event-time stream joins with paced ingestion, on Spark."""
