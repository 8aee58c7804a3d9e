"""Operators for preparing large training corpora.

The rest of the library doesn't import this subpackage; it can be removed.
"""
