"""Streaming of the sequence anonymizer."""
