"""Topic models by delayed-count sampling, and the operators around them, for Spark."""
