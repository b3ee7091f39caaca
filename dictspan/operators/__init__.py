"""Operators of approximate dictionary extraction, and relational operators around matches."""
