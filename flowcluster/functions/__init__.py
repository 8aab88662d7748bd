"""Column expressions of the objective and of moves."""
