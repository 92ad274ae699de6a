"""Temporal path analytics on Spark: condense a temporal graph once, answer path queries in one scan."""
