"""Operators of a training-data pipeline; nothing outside this subpackage imports it.

``registry.queries()`` and ``registry.oracle_sql()`` list the queries.
"""
