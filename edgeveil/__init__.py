"""Private (p, q)-biclique counting on bipartite graphs, Spark-first."""
