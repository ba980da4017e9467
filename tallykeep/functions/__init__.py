"""Part of tallykeep."""
