"""Query-aware stream partitioning on Spark."""
