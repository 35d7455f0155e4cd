"""Operators on documents for pipelines that prepare training text.

Nothing else in the package imports this subpackage.
"""
