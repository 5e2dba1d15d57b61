"""reelgraph: staged media-style pipelines as Spark DataFrame programs."""
