"""Cost lists, base plans, merges and the native search as logical plans."""
