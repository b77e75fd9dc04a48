"""Choosing and rewriting plans."""
