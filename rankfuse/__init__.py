"""Spark-native joining of ranked inputs."""
