"""Tie rules: statements about who links to whom in attributed networks, mined with Spark."""
