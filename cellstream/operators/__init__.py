"""Operators on DataFrames: sheets, windows, time, merging, recurrences, joins."""
