"""Column functions: symbols, episode counting, and the SQL surface."""
