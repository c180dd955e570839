"""Method choice, measures, storage."""
