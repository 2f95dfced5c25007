"""Parameters, thresholds, dictionaries and predicates."""
