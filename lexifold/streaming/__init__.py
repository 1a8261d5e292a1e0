"""Query streams and query distributions over time."""
