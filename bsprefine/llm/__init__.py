"""Operators for preparing training text: tokens, packing, deduplication, rules, personal data, scoring.

Nothing outside this subpackage imports it; its queries are in :mod:`bsprefine.llm.queries`.
"""
