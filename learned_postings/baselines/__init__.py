"""Conventional codecs to compare with."""
