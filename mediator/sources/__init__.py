"""Catalogues: sources, their attributes, tuples and characteristics."""
