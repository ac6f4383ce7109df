"""Dataset search: a sectioned positional index, atoms, scores and facets."""
