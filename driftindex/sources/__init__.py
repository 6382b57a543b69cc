"""Vector sets, readers and writers."""
