"""Streams of tensor increments."""
