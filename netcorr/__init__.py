"""Spark-native engine that scores how strongly events follow the structure of a graph."""
