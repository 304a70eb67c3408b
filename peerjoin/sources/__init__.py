"""Inputs, derived views and sinks."""
