"""Training-data operators: one module per operator, each usable alone.

Nothing outside this folder imports it.
"""
