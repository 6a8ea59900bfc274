"""A Spark-native engine for (p, q)-bicliques of bipartite graphs."""
