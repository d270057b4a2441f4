"""Event-log summarisation by learned operating states, on Spark."""
