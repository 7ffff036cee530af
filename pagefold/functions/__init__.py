"""Scalar building blocks: page encodings, digests, collision arithmetic, SQL functions."""
