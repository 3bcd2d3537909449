"""Operators of a training-data pipeline. Nothing outside this package imports it
but the optional block of __spark_entry__.py."""
