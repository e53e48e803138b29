"""Operators over collections of uncertain strings; each takes and returns DataFrames."""
