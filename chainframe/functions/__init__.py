"""Expressions: counter-addressed random variates, fixed-point numbers, vectors in arrays."""
