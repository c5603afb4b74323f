"""Graph alignment on Spark: candidates, message passing, dominant-edge matching, measures."""
