"""Column expressions: draws, formulas."""
