"""Lock-conflict and deadlock analytics for Spark."""
