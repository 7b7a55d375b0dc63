"""Execution of plans on Spark, and the joins around them."""
