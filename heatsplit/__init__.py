"""Spark-native separation of hot records from cold ones, from logs of record accesses."""
