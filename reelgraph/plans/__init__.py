"""plans of reelgraph."""
