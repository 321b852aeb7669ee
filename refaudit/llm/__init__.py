"""Operators for preparing training corpora: filtering, deduplication, mixing, packing, chat rendering.

Nothing outside this subpackage imports it; see queries.py for the registered queries.
"""
