"""Spark-native keyword search over labelled trees, ranked by how strongly the fields of an answer predict each other."""
