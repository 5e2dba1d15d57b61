"""streaming of reelgraph."""
