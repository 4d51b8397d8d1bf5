"""Live Near sets and incremental edges."""
