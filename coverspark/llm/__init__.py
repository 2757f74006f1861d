"""Operators for preparing training text at corpus scale.

Nothing outside this package imports it.  Conventions shared by all
operators: a null text counts as an empty one unless the docstring says
otherwise, columns that an operator does not name are ignored, an empty table
gives an empty result of the same schema, and repeated rows are kept as often
as they occur.
"""
