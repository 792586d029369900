"""Operators for preparing language-model training data: one module each, all usable on any DataFrame.

Nothing outside this subpackage imports it. Every operator takes the names of
its id and text columns, selects only what it needs (so extra columns with
clashing names cannot interfere) and documents what it does with nulls, empty
texts, ties and repeated rows.
"""
