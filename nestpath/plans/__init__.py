"""Query catalogue, shared scratch space and session helpers."""
