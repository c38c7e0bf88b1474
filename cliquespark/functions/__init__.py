"""Column functions, table functions and the running-time model."""
