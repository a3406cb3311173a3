"""Raw encodings, readers and writers."""
