"""Part of the pair-cover engine."""
