"""Operators over bitexts, language models and phrase tables."""
