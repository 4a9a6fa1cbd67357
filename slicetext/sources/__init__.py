"""Where collections come from and where indexes are kept."""
