"""Functions around the methods: as-of joins, user functions for SQL."""
