"""Functions of the sequence anonymizer."""
