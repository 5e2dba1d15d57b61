"""functions of reelgraph."""
