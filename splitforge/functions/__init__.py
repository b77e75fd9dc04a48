"""Scalar pieces: key encoding, key ranges, overlap classes, page directories."""
