"""Formulas and the sheet function library."""
