"""Operators that prepare large text corpora for training.

Nothing outside this package imports it; it can be deleted as a whole.
"""
