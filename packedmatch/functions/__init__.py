"""SQL surface: scalar functions, table functions and aggregates."""
