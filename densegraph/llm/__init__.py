"""Operators of a training-data pipeline; nothing else in the library imports this subpackage.

Every operator takes and returns DataFrames, selects the columns it needs by name at its entry (so extra
columns, whatever they are called, can't clash), and says in its docstring what it gives for nulls, empty
texts, ties and repeated rows.
"""
