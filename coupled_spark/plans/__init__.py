"""Physical choices, cost formulas and the SQL surface."""
