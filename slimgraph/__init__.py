"""Long-backbone graph-pattern mining on Spark."""
