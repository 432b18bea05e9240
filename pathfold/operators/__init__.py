"""Relational operators and every closure method."""
