"""The query catalogue and the SQL of the same results."""
