"""Materialisation, plan checks, and the registered queries."""
