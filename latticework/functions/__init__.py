"""Column functions on attribute sets."""
