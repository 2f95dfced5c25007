"""Relational building blocks of the two miners."""
