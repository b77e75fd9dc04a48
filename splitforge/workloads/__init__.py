"""The experiments on the given tables; importing this registers their queries."""

from . import catalogue, indexes, jobs, joins

__all__ = ["catalogue", "indexes", "jobs", "joins"]
