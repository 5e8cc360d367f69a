"""Training-data operators: scoring, filtering, de-duplication, mixing and formatting of text tables.

Nothing outside this subpackage imports it.  Every operator takes and returns DataFrames; the thin queries that
apply each one to its whole table are in :mod:`tracekit.llm.queries`.
"""
