"""Access layer, hierarchy, information content, mappings, text, services, top-k strategies."""
