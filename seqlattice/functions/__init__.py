"""Part of the frequent-sequence engine."""
