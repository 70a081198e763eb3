"""Spark-native mining of fault-tolerant repeating patterns in ordered sequences."""
