"""Training-data operators: ten stand-alone methods plus the queries that apply them.

Nothing else in the package imports this subpackage; it may be deleted as a whole.
"""
