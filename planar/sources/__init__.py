"""Inputs: geometric fixtures of the given tables, text and WKT."""
