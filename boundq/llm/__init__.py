"""Operators for large text corpora (training-data preparation); nothing else in boundq imports this subpackage."""
