"""DataFrame operators of the row-pair and column-matching methods."""
