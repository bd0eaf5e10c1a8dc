"""What the sheets are compared with."""
