"""Raw filters and functions on raw records."""
