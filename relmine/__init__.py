"""Pattern mining over Spark DataFrames: taxonomy-aware itemsets and timed sequences."""
