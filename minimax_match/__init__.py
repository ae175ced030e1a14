"""Spark-native minimax capacity matching: solvers, baselines, measures and the operators around them."""
