"""Operators of a training-data pipeline over text, vectors, pages and conversations."""
