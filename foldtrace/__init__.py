"""Folding of ordered call traces into signature tables and grammars, on Spark DataFrames."""
