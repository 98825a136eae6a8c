"""Operators for preparing training text at scale.

Nothing outside this subpackage imports it.  Each module holds one operator with a general
interface; ``queries`` binds them to the given tables.
"""
