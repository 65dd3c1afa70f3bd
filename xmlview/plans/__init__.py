"""Template trees, the cost model, and the choice of fragments and anchors."""
