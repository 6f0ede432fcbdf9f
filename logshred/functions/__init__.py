"""Column functions: structure of values, integer text predicates, specifications and bitmaps."""
