"""Spark-native engine for collective dumps that count natural replicas before sending new ones."""
