"""Plans, costs, audits, and the queries built on the operators."""
