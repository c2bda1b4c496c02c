"""SQL functions, aggregates and table functions."""
