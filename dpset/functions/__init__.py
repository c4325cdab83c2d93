"""Column expressions: taxonomy, cuts, noise, budgets, thresholds."""
