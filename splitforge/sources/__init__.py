"""Readers of the stored layouts, and format conversion."""
