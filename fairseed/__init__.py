"""Spark-native engine for worst-case-fair influence seeding."""
