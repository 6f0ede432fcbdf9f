"""Ingestion: templates, the warehouse of structures, matching, placeholders and the store of units."""
