"""Training-data operators.

Self-contained: nothing else in the library imports this subpackage, so it can
be removed without touching the skyline engine.
"""
