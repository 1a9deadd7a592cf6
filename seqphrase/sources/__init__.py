"""Reading and writing: tables, text, JSON lines, CSV, column format, streams."""
