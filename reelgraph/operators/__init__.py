"""operators of reelgraph."""
