"""Tables, star and mixture views, and row numbers."""
