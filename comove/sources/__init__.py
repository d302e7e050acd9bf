"""Position views, readers and writers."""
