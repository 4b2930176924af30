"""Column expressions: scores, ceilings in closed form, angles, portable synthetic attributes."""
