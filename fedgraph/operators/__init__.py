"""Support operators: each a DataFrame query with SQL for the same rows."""
