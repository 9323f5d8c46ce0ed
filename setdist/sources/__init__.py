"""Point sets from tables, files and a generator."""
