"""Training-data operators: one module per operator, plus shared byte, graph and storage helpers.

Nothing else in the library imports this subpackage.
"""
