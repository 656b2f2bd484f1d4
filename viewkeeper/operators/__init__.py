"""Bags of rows and the relational operators that view definitions use."""
