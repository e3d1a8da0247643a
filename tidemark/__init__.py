"""Top-K joins under monotone scores, on Spark."""
