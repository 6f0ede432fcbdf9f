"""What the engine is compared with: plain search, one global pattern, local patterns, and its own ablations."""
