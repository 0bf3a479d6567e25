"""Structures that the extrema tree is compared with."""
