"""Learned, error-bounded compression of posting lists, and queries on the compressed form, for Spark."""
