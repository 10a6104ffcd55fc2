"""Query classes with batch, unit, batch-update and baseline algorithms."""
