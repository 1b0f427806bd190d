"""Column functions and weighting schemes."""
