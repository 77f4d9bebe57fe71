"""Bound linear recursive queries on Spark, and the operators around them."""
