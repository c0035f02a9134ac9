"""Operators over micro-batches."""
