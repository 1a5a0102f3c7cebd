"""Operators of a training-data pipeline: sharding, quality rules, tokenising, near and exact
duplicates, packing, secret scans.  Nothing outside this subpackage imports it."""
