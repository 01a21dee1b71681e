"""Spark-native minimum spanning forests, and the relational surface around them."""
