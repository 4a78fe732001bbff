"""Training-data operators: filtering, near-duplicates, mixing, tokenising, archives and search at corpus scale."""
