"""Training-data operators: ten corpus operators and their registered queries.

Nothing else in the library imports this subpackage.
"""
