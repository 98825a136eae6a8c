"""Planning of shared work."""
