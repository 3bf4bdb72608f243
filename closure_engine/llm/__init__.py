"""Operators of a large-scale training-data pipeline.

Self-contained: nothing else in the library imports this subpackage, and it can be
removed without touching the rest.  Each module holds one operator with a general
interface; ``queries`` derives the registered result tables from them.
"""
