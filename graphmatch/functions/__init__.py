"""Label functions, units and the dictionary of related terms."""
