"""Operators of a training-data pipeline: ten methods on raw text, urls and vectors.

Nothing outside this folder imports it; ``queries()`` and ``oracle_sql()``
live in :mod:`rangesieve.llm.registry`.
"""
