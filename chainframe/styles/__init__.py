"""Execution styles: dataflow, relational, pull graph, push graph, super-block.  Each module holds all models' steps in one style."""
