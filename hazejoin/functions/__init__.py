"""Column functions over uncertain strings, match bounds and letter frequencies; all are built-in expressions."""
