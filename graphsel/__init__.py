"""Spark-native selectivity estimation over text-rich graphs, with the operators around it."""
