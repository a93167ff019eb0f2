"""Operators of a training-data pipeline: packing, near-dedup, decontamination,
language ID, substring dedup, quality, WARC, token counts, HTML extraction.

Nothing outside this subpackage imports it.
"""
