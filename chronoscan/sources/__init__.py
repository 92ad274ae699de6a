"""Edge tables: builders over relational tables, file formats, and validation."""
