"""Geometry expressions and their SQL names."""
