"""Executable operators: linear algebra, database programs, relational operators and IR lowering."""
