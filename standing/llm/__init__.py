"""Operators for preparing language-model training data at scale.

Nothing outside this subpackage imports it; it imports nothing of the rest of the library.
"""
