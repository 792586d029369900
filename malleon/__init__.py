"""A Spark engine for tables whose structure keeps changing: nested-table algebra, vertical storage, dependency induction and guidance."""
