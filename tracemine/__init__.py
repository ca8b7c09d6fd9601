"""Spark-native diagnosis of anomalies from kernel-call traces."""
