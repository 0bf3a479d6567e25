"""Succinct building blocks and SQL functions."""
