"""Part of the reordering engine."""
