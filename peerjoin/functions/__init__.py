"""Comparison primitives and SQL text helpers."""
