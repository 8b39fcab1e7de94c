"""Shell counts around centre points, and the operators around them, on Spark."""
