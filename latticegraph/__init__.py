"""Spark-native analytics over large weighted graphs and multigraphs, cut on three axes."""
