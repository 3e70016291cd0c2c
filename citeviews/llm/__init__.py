"""Operators that prepare text for language-model training, as Spark plans.

Nothing outside this subpackage imports it.  Each module holds one operator
with its own general interface; ``queries`` registers the thin ``opN_*``
queries over the given tables.
"""
