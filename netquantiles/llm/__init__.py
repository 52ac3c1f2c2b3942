"""Training-data operators: ten text operators and their registered queries.

Nothing outside this subpackage imports it, so it can be removed whole.
"""
