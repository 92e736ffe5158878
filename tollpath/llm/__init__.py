"""Operators for large training-text corpora.  Nothing else in the package imports this one.

Each module holds one operator with its own general interface; ``registry``
maps the registered query names to thin callables over them.
"""
