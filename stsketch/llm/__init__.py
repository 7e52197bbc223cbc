"""Operators of a training-data pipeline.

Nothing else in the library imports this subpackage; ``queries`` holds the
driver's queries over them.
"""
