"""Shape-hiding primitives and relational operators."""
