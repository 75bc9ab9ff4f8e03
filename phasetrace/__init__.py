"""Phase-aware trace clustering for Spark."""
