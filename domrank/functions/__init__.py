"""Column expressions and closed formulas."""
