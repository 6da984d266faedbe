"""Relational operators round the advisor, as thin functions over DataFrames."""
