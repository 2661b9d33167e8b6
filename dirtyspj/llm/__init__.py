"""Operators for large text corpora: filters, scans, models, de-duplication and token output.

Nothing else in the library imports this subpackage. ``queries`` holds what the driver runs;
each operator lives in a module of its own and takes and returns DataFrames.
"""
