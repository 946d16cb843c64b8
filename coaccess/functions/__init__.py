"""Column functions: hashes that DuckDB repeats, losses, costs, step sizes."""
