"""User-defined functions for the DataFrame and SQL surfaces."""
