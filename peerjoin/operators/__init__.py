"""Evaluation strategies and the joins around them."""
