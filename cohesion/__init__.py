"""Cohesive search in bipartite graphs on Spark, with the operators around it."""
