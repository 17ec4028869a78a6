"""Where tables and update streams come from, and where answers go."""
