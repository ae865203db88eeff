"""Point sets from tables, and files."""
