"""Operators for preparing text corpora: ten building blocks and the queries that apply them.

Nothing outside this subpackage imports it, and it imports nothing from the rest of the library, so either side can be removed.
"""
