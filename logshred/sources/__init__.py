"""Logs to read: rendered from tables, text files, blocks and samples, and the store of units."""
