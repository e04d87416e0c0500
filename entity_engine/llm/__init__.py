"""Operators for preparing very large text corpora.

Each module holds one operator with a general interface; ``queries`` binds them
to the fixed result tables.  Nothing outside this package imports it.
"""
