"""The systems that the engine is compared with, re-expressed on plain DataFrames.

Each has the signature and result of the method that it replaces, and returns step logs too.
"""
