"""Planning helpers: lineage cuts and size-checked broadcasts."""
