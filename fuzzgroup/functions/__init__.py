"""Column functions: binning and bit vectors."""
