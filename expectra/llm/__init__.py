"""Corpus-preparation operators: one module per operator, self-contained.

Nothing else in the library imports this subpackage.
"""
