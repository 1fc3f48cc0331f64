"""Edge sources: tables, generators, text and binary files."""
