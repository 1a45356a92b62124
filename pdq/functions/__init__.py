"""Part of the pdq engine."""
