"""Relations bound to tables, files and streams."""
