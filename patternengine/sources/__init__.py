"""Property graphs from ordinary tables, and readers and writers."""
