"""Graphs from tables and files, and back."""
