"""Generated points, the Spark data source, loading and saving."""
