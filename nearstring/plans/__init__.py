"""Physical strategies, measures, tuning and SQL text."""
