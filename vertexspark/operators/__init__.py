"""User-defined compute, combiners and table functions."""
