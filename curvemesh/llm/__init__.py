"""Operators for preparing training text at scale.

Each module holds one operator with a general interface; ``queries`` binds them
to the project tables. Nothing outside this subpackage imports it.
"""
