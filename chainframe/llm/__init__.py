"""Operators for building training corpora at scale.

Nothing else in ``chainframe`` imports this subpackage.  Each module holds one operator with its own general interface;
``queries`` derives the registered ``opN_*`` queries from them.
"""
