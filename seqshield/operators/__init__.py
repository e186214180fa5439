"""Operators of the sequence anonymizer."""
