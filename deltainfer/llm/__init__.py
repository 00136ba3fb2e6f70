"""Operators for large training-text corpora.

Nothing outside this subpackage imports it: the folder can be removed and the
graph engine keeps working.
"""
