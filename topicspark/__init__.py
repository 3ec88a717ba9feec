"""Spark-native topic inference: samplers, exchange, placement and the operators around them."""
