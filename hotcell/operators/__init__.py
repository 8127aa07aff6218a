"""Range queries, routing, merging and the static competitors."""
