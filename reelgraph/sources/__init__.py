"""sources of reelgraph."""
