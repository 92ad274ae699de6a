"""Relational and streaming operators around the methods."""
