"""Operators: the nested algebra, span tables, data changes, dependencies and guidance."""
