"""Epochs as a stream."""
