"""Spark-native engine for mining association rules over many resources, gated by group size."""
