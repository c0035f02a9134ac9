"""Shape-hiding relational operators for PySpark."""
