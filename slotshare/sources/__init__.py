"""Tables: the derived market views, readers and writers."""
