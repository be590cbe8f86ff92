"""Operators for preparing training data of language models.

Nothing else in the library imports this subpackage; `registry` holds its queries.
"""
