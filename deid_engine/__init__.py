"""Spark-native engine for de-identifying structured records and free text together."""
