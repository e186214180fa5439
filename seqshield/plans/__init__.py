"""Plans of the sequence anonymizer."""
