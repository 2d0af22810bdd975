"""Operators of a training-data pipeline over text, vectors and web pages.

Nothing outside this subpackage imports it.
"""
