"""Spark-native relevance engine: content and audience scores in tandem."""
