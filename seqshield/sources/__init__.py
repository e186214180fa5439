"""Sources of the sequence anonymizer."""
