"""Training-data operators: ten corpus operators and the helpers they share.

Nothing else in the library imports this subpackage.  Every operator takes and returns
DataFrames; module docstrings state the defined result for nulls, empty texts, ties,
repeated rows and empty tables.
"""
