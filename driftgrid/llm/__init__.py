"""Operators for building training corpora; nothing else in the library imports this subpackage.

Every operator takes and returns DataFrames, works on the columns it is told to use, and keeps its own
column names apart from the caller's by selecting before it joins.  `queries` holds the registered
queries and their SQL; the `corpus_pipeline` script at the top of the repository chains four operators.
"""
