"""Topic-evolution analytics on Spark: periods, topics, pivot graphs, metrics and a query language."""
