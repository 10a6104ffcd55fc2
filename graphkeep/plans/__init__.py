"""Loops over DataFrame plans: lineage cuts, levels, localities."""
