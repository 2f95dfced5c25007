"""Operators for preparing text corpora.  Nothing else in relmine imports this subpackage."""
