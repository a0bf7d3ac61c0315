"""Networks, similarity, indexes, changes, centrality, tracking and measures."""
