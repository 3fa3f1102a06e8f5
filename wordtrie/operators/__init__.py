"""Relational operators and scalar functions that searches and data preparation use, one query each."""
