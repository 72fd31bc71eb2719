"""Column functions: integer geometry and the reproducible random sequence."""
