"""Top-k conjunctive queries on Spark: the best k rows of a join without the join."""
