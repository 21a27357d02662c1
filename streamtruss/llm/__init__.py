"""Operators of a training-data pipeline: text, links and vectors at corpus scale.

Nothing else in the library imports this subpackage.
"""
