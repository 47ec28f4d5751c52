"""The registry of queries and the SQL that states their results."""
