"""Baskets, taxonomies and data-sequences from tables and files, and where results go."""
