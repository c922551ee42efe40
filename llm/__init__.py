"""Training-data operators: ten corpus operators, their queries and their SQL.

Nothing else in the library imports this package.
"""
