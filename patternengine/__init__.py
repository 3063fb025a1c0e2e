"""Interactive graph-pattern matching on ordinary tables, planned above Catalyst and run as DataFrames."""
