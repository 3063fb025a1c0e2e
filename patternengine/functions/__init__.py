"""User functions in SQL: scalar, aggregate and table-valued."""
