"""Operators of a training-data pipeline: search, dedup, filtering, mixing, sharding, scans and counts.

Nothing outside this subpackage imports it.  Each operator lives in its own module with a general
interface; ``queries`` holds the thin ``opN_<name>`` queries over whole tables.
"""
