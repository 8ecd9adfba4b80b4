"""Relational operators around the algebra."""
