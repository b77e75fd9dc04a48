"""Distributed operators: split index, co-located joins, the ten-hook job plan."""
