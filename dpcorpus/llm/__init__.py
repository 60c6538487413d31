"""Operators of a large-scale training-data pipeline.

Nothing outside this subpackage imports it. ``registry`` holds the thin queries
and their SQL, each operator has a module of its own, ``common`` and ``textkernels``
hold what they share.
"""
