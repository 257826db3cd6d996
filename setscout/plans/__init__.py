"""Search plans and the query catalogue."""
