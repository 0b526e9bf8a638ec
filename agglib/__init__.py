"""Statistics over row ranges from reusable per-chunk aggregates, on Spark."""
